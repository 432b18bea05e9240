"""Kernels and laws without Spark: worked matrices, definitions, inverses and random graphs."""

import numpy as np
import pytest

from pathfold.functions import algebra as A
from pathfold.functions import kernels as K
from pathfold.functions import properties as P
from pathfold.plans.meter import page_faults

FOUR = [(0, 1, 4), (0, 2, 2), (2, 1, 1), (1, 3, 5), (2, 3, 8), (3, 0, 7)]
SHORTEST = [[0, 3, 2, 8], [12, 0, 14, 5], [13, 1, 0, 6], [7, 10, 9, 0]]


def dense(rows, n, alg):
    out = np.full((n, n), float(alg.zero))
    for i, j, x in rows:
        out[i, j] = x
    return out


@pytest.mark.parametrize("method", [K.pivot, K.two_pass])
def test_worked_shortest(method):
    assert method(K.matrix(FOUR, 4, A.shortest), A.shortest).tolist() == SHORTEST


def test_worked_other_methods():
    assert dense(K.two_pass_tuples(FOUR, A.shortest), 4, A.shortest).tolist() == SHORTEST
    assert dense(K.settle(FOUR, A.shortest), 4, A.shortest).tolist() == SHORTEST


def test_worked_widest_reliable_and_acyclic():
    w = K.pivot(K.matrix(FOUR, 4, A.widest), A.widest)
    np.fill_diagonal(w, 0)
    assert w.tolist() == [[0, 4, 2, 4], [5, 0, 2, 5], [7, 4, 0, 8], [7, 4, 2, 0]]
    r = K.pivot(K.matrix([(i, j, 1 - x / 16) for i, j, x in FOUR], 4, A.reliable), A.reliable)
    assert r[0].tolist() == [1, 0.8203125, 0.875, 0.56396484375]
    counts = K.two_pass(K.matrix(FOUR[:-1], 4, A.parts_count), A.parts_count)
    assert counts.tolist() == [[1, 6, 2, 46], [0, 1, 0, 5], [0, 1, 1, 13], [0, 0, 0, 1]]
    late = K.pivot(K.matrix(FOUR[:-1], 4, A.critical), A.critical)
    assert late[0].tolist() == [0, 4, 2, 10]


def test_visits_equal_the_inverse():
    m = np.random.default_rng(0).random((6, 6))
    m = m / m.sum(axis=1, keepdims=True) * 0.9
    wanted = np.linalg.inv(np.eye(6) - m)
    assert np.allclose(K.pivot(m.copy(), A.visits), wanted) and np.allclose(K.two_pass(m.copy(), A.visits), wanted)
    rows = [(i, j, m[i, j]) for i in range(6) for j in range(6)]
    assert np.allclose(dense(K.two_pass_tuples(rows, A.visits), 6, A.visits), wanted)


def test_loop_on_the_only_vertex_is_starred():
    for method in (K.pivot, K.two_pass):
        assert method(np.array([[0.5]]), A.visits)[0, 0] == 2.0


@pytest.mark.parametrize("alg", [A.shortest, A.widest, A.reliable])
def test_random_graphs_agree_with_the_definition(alg):
    rng = np.random.default_rng(3)
    for _ in range(60):
        n = int(rng.integers(1, 7))
        rows = [(i, j, float(rng.integers(1, 9)) if alg is not A.reliable else float(rng.integers(1, 9)) / 8) for i in range(n) for j in range(n) if rng.random() < 0.35]
        wanted = {k: float(v) for k, v in K.brute_force(rows, alg).items()}
        vertices = sorted({v for i, j, _ in rows for v in (i, j)})
        for found in (K.two_pass_tuples(rows, alg), K.settle(rows, alg)):
            assert {(i, j): pytest.approx(float(x)) for i, j, x in found} == wanted
        a = K.pivot(K.matrix(rows, n, alg), alg)
        assert all(a[i, j] == pytest.approx(wanted.get((i, j), float(alg.zero))) for i in vertices for j in vertices)


def test_set_valued_algebras_agree_with_the_definition():
    rng = np.random.default_rng(5)
    for _ in range(40):
        rows = [(int(i), int(j), frozenset({(int(d), int(d + t))})) for i, j, d, t in zip(rng.integers(0, 4, 7), rng.integers(0, 4, 7), rng.integers(0, 9, 7), rng.integers(1, 4, 7), strict=True)]
        for alg in (A.exact_connections, A.stopover_connections):
            wanted = {k: v for k, v in K.brute_force(rows, alg, most_edges=9).items() if v}
            assert {(i, j): x for i, j, x in K.two_pass_tuples(rows, alg, reflexive=False)} == wanted


def test_laws_and_properties():
    for alg, samples in ((A.shortest, [0, 1, 3]), (A.reliable, [0.5, 0.25]), (A.critical, [-1.0, -2.0]), (A.parts_count, [0, 2]), (A.visits, [0.5, 0.25])):
        assert P.check_laws(alg, samples).holds, alg.name
    assert P.is_maximizing(A.shortest, [1, 2]) and not P.is_maximizing(A.critical, [1, 2])
    assert P.is_absorptive_algebra(A.widest, [1, 2]) and not P.is_absorptive_algebra(A.parts_count, [1, 2])
    broken = A.custom("average", None, None, 0.0, 0.0, lambda a, b: (a + b) / 2, lambda a, b: a + b)
    assert not P.check_laws(broken, [1.0, 3.0]).holds


def test_settlement_examines_fewer_products():
    chain = [(i, i + 1, 1) for i in range(32)]
    a, b = K.Counts(), K.Counts()
    K.pivot(K.matrix(chain, 33, A.shortest), A.shortest, star=False, counts=a)
    K.settle(chain, A.shortest, counts=b)
    assert b.times < a.times


def test_row_order_pages_less_where_sparse():
    sparse = [page_faults(o, 120, 0.005, 12) for o in ("column", "row")]
    full = [page_faults(o, 120, 0.3, 12) for o in ("column", "row")]
    assert sparse[1] * 10 < sparse[0] and full[1] > 0.5 * full[0]
