"""Widest paths of symmetric relations by thresholds, against plain best-first settlement and the definition."""

import random

import pytest

from pathfold.functions import algebra as A
from pathfold.functions.kernels import brute_force
from pathfold.operators import bottleneck, growing, settle
from pathfold.plans.planner import closure


def graph(seed: int) -> list:
    rng = random.Random(seed)
    rows = {(a, b): rng.randint(1, 6) for a, b in (sorted(rng.sample(range(30), 2)) for _ in range(34))}
    return [(i, j, x) for (a, b), x in rows.items() for i, j in ((a, b), (b, a))] + [(3, 3, 9), (40, 40, 2)]


@pytest.mark.parametrize("seed", [1, 2])
def test_thresholds_equal_definition(spark, seed):
    """F1, F8, F13: joined pairs of pairs grew with the cube of a similar group."""
    rows = graph(seed)
    e = spark.createDataFrame(rows, "src long, dst long, label long")
    wanted = brute_force(rows, A.widest, False)
    for how in ("auto", "by_thresholds", "settle_batched"):
        result = closure(e, A.widest, how, reflexive=False)
        got = {(r.src, r.dst): r.label for r in result.df.collect()}
        assert got == {p: x for p, x in wanted.items() if how != "settle_batched" or p[0] != p[1]}
        assert result.meter.pairs == len(got) and (how != "settle_batched" or result.meter.rounds <= 6)
    assert {(r.src, r.dst): r.label for r in settle.batched(e, A.widest).df.collect()} == brute_force(rows, A.widest)


def test_one_way_relations_are_left_to_the_other_methods(spark):
    e = spark.createDataFrame([(1, 2, 3), (2, 3, 4)], "src long, dst long, label long")
    assert not bottleneck.fits(e, A.widest)
    assert {(r.src, r.dst, r.label) for r in settle.batched(e, A.widest, False).df.collect()} == {(1, 2, 3), (2, 3, 4), (1, 3, 3)}
    assert growing.doubling(e, A.widest, False).meter.pairs == 3
