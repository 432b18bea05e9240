"""Growing in tasks against the rounds of joins and the definition."""

import random

import pytest

from pathfold.functions import algebra as A
from pathfold.functions.kernels import brute_force
from pathfold.operators import growing, islands
from pathfold.plans.planner import closure


def forest(seed: int, cyclic: bool) -> list:
    """Several parts, with parallel edges; edges of a part lie in all partitions."""
    rng = random.Random(seed)
    rows = [(a + 50 * k, b + 50 * k, rng.randint(1, 9)) for k in range(4) for a, b in (rng.sample(range(9), 2) for _ in range(9 + 2 * k))]
    rows = rows if cyclic else [(min(a, b), max(a, b), x) for a, b, x in rows]
    return rows + rows[:3]


@pytest.mark.parametrize("how", ["frontier", "semi_naive", "doubling"])
def test_parts_grow_as_the_definition_says(spark, how):
    """every round of the orders was joined and written as a table."""
    for alg, cyclic in ((A.critical, False), (A.shortest, True), (A.widest, True)):
        rows = forest(3, cyclic)
        e = spark.createDataFrame([*rows, (None, 1, 1), (1, None, 1), (7, 8, None)], "src long, dst long, label long").repartition(3)
        for reflexive in (True, False):
            found = islands.closed(e, alg, how, reflexive)
            assert {(r.src, r.dst): r.label for r in found.df.collect()} == brute_force(rows, alg, reflexive)
            assert found.df.count() == found.meter.pairs == closure(e, alg, how, reflexive).meter.pairs


@pytest.mark.parametrize("how", ["frontier", "semi_naive", "doubling"])
def test_costs_are_those_of_the_joined_rounds(spark, how):
    e = spark.createDataFrame([(a, b, x) for a, b, x in forest(5, False) if a < 100], "src int, dst int, label long").repartition(2)
    own, joined = islands.closed(e, A.critical, how, True), getattr(growing, how)(e, A.critical)
    assert sorted(own.df.collect()) == sorted(joined.df.collect()) and own.df.schema == joined.df.schema
    assert [getattr(own.meter, k) for k in ("rounds", "times_ops", "plus_ops", "derivations", "pairs")] == [getattr(joined.meter, k) for k in ("rounds", "times_ops", "plus_ops", "derivations", "pairs")]


def test_what_does_not_fit_is_refused_or_left(spark, monkeypatch):
    e = spark.createDataFrame([(1, 2, 1 << 62), (2, 3, 1 << 62)], "src long, dst long, label long")
    with pytest.raises(OverflowError):
        closure(e, A.critical, "frontier")
    with pytest.raises(growing.NonAbsorptiveGraphError):
        closure(spark.createDataFrame([(1, 2, 1), (2, 1, 1), (5, 6, 1)], "src long, dst long, label long"), A.critical, "semi_naive")
    assert not islands.fits(spark.createDataFrame([("a", "b", 1)], "src string, dst string, label long"), A.critical)
    chain = spark.createDataFrame([(i, i + 1, 1) for i in range(5)], "src long, dst long, label long")
    monkeypatch.setattr(islands, "MOST_EDGES", 4)  # a part with more edges is left to the joins
    assert islands.closed(chain, A.critical, "frontier", True) is None and closure(chain, A.critical, "frontier").meter.pairs == 21
    monkeypatch.setattr(islands, "MOST_LINKS", 0)
    assert islands.closed(spark.createDataFrame([(1, 2, 1), (2, 3, 1), (3, 4, 1), (4, 5, 1)], "src long, dst long, label long").repartition(4), A.critical, "frontier", True) is None
