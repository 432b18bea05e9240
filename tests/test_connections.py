"""Sets of connections in bit matrices, against a plain fixpoint over single legs."""

import datetime
import random
import re
import time
from dataclasses import replace

import numpy as np
import pytest

from pathfold.functions import algebra as A
from pathfold.operators import connections, direct, growing
from pathfold.plans.planner import closure
from pathfold.sources import graphs

DAY = datetime.date(1997, 1, 1)


def legs(vertices: int, n: int, days: int, seed: int) -> set:
    rng = random.Random(seed)
    out = set()
    while len(out) < n:
        dep = rng.randrange(days)
        out.add((rng.randrange(vertices), rng.randrange(vertices), dep, dep + rng.randint(1, 9)))
    return out


def fixpoint(rows: set, meets) -> set:
    known, last = set(rows), set(rows)
    while last:
        last = {(i, l, d, a) for i, j, d, b in last for k, l, c, a in rows if j == k and meets(b, c)} - known
        known |= last
    return known


def frame(spark, rows: set):
    day = lambda k: DAY + datetime.timedelta(k)
    return spark.createDataFrame([(i, j, (day(d), day(a))) for i, j, d, a in sorted(rows)], "src int, dst int, label struct<dep:date,arr:date>")


def found(result) -> set:
    return {(r.src, r.dst, (r.label.dep - DAY).days, (r.label.arr - DAY).days) for r in result.df.collect()}


CASES = {"exact": (A.exact_connections, lambda b, c: b == c), "stopover": (A.stopover_connections, lambda b, c: b < c), "between": (A.stopover_between(1, 5), lambda b, c: 1 <= c - b <= 5)}


@pytest.mark.parametrize("case", CASES)
def test_semi_naive_equals_fixpoint(spark, case):
    """F4, F14."""
    alg, meets = CASES[case]
    rows = legs(5, 60, 40, 1)
    result = growing.semi_naive(frame(spark, rows), alg, False)
    assert found(result) == fixpoint(rows, meets)
    assert result.meter.pairs == len(fixpoint(rows, meets)) and result.meter.rounds > 1
    assert connections.fits(frame(spark, rows), alg)


def test_auto_closes_dense_sets(spark):
    """every one of 2,000 legs meets about half of the others' departures, so joined legs would number millions a round."""
    rows = legs(4, 2000, 200, 2)
    result = closure(frame(spark, rows), A.stopover_connections)
    assert {(r.src, r.dst) for r in result.df.select("src", "dst").distinct().collect()} == {(i, j) for i in range(4) for j in range(4)}
    starts, ends = {(i, d) for i, _, d, _ in rows}, {(j, a) for _, j, _, a in rows}
    assert result.meter.pairs <= len(starts) * len(ends) and result.meter.method == "semi_naive"
    assert not [p for p in result.df.select("label.dep", "label.arr").collect() if p.dep >= p.arr]


def test_absent_days_meet_nothing(spark):
    """elements with a null day stay, and chain with nothing on that side."""
    e = spark.createDataFrame([(1, 2, (DAY, None)), (2, 3, (DAY + datetime.timedelta(3), DAY + datetime.timedelta(4))), (0, 2, (None, DAY + datetime.timedelta(1)))], "src int, dst int, label struct<dep:date,arr:date>")
    got = {(r.src, r.dst, r.label.dep, r.label.arr) for r in growing.semi_naive(e, A.stopover_between(1, 30), False).df.collect()}
    assert got == {(r.src, r.dst, r.label.dep, r.label.arr) for r in e.collect()} | {(0, 3, None, DAY + datetime.timedelta(4))}


@pytest.mark.parametrize("case", CASES)
def test_frontier_and_elimination_equal_fixpoint(spark, case):
    """F10, F12."""
    alg, meets = CASES[case]
    rows = legs(5, 60, 40, 3)
    for result in (growing.frontier(frame(spark, rows), alg, False), direct.two_pass_tuples(frame(spark, rows), alg, star=True, reflexive=False)):
        assert found(result) == fixpoint(rows, meets) and result.meter.times_ops > 0


def by_days(rows: set, meets) -> dict:
    """Departures (vertex, day) that reach each (vertex, arrival), as bits in order, from the legs in order of their days alone."""
    place = {v: k for k, v in enumerate(sorted({(i, d) for i, _, d, _ in rows}))}
    reach, ready = {}, {}
    for i, j, d, a in sorted(rows, key=lambda r: r[2]):
        if (i, d) not in ready:
            ready[i, d] = 1 << place[i, d]
            for b in range(d):
                if (i, b) in reach and meets(b, d):
                    ready[i, d] |= reach[i, b]
        reach[j, a] = reach.get((j, a), 0) | ready[i, d]
    return reach


def grown(rows: set, alg, changed_only: bool = True) -> tuple[dict, int]:
    src, dst, dep, arr = (np.array(c) for c in zip(*sorted(rows), strict=True))
    packed = connections.Packed.of(src.tolist(), dst.tolist(), dep.astype(float), arr.astype(float), alg)
    reach, rounds = dict.fromkeys(zip(packed.dst.tolist(), packed.arr.tolist(), strict=True), 0), 0
    for word in range(-(-len(packed.dep) // connections.WORD)):
        known, took, _ = connections.grow(word, packed, changed_only)
        rounds = max(rounds, took)
        for key, bits in zip(reach, known.tolist(), strict=True):
            reach[key] |= bits << word * connections.WORD
    return reach, rounds


@pytest.mark.parametrize("days", [None, (1, 30)])
def test_a_year_of_dense_legs_grows_in_words(days):
    """every day of 25 vertices beside every other. By products of bit matrices this took minutes."""
    alg, meets = (A.stopover_connections, lambda b, c: b < c) if days is None else (A.stopover_between(*days), lambda b, c: days[0] <= c - b <= days[1])
    rows = legs(25, 40_000, 365, 7)
    began = time.process_time()
    found, rounds = grown(rows, alg)
    assert time.process_time() - began < 20 and rounds > 2
    assert found == by_days(rows, meets)


@pytest.mark.parametrize("changed_only", [True, False])
def test_waits_with_gaps(changed_only):
    """A departure may meet several runs of arrivals: of one, two, three or more days, or none."""
    met = {1, 3, 4, 7, 8, 9, 12, 13, 14, 15, 16}
    alg = replace(A.stopover_connections, meets=lambda arr, dep: np.isin(dep - arr, list(met)))
    rows = legs(4, 150, 60, 5)
    assert grown(rows, alg, changed_only)[0] == by_days(rows, lambda b, c: c - b in met)


def test_no_legs(spark):
    result = growing.semi_naive(frame(spark, legs(2, 1, 3, 1)).where("src > 9"), A.stopover_connections, False)
    assert result.df.collect() == [] and result.meter.pairs == 0


@pytest.mark.parametrize("most", [30, 120])
def test_flights_at_the_ends_of_the_year(spark, tmp_path, most):
    """items leave by their own date before they are joined, and none that the orders' dates would keep."""
    days = [datetime.date(1996, 12, 30) + datetime.timedelta(k) for k in (*range(5), *range(364, 371))]
    waits = [None, -1, 0, 1, 2, most - 1, most, most + 1]
    both = [(d, None if w is None else d + datetime.timedelta(w)) for d in days for w in waits] + [(None, days[3])]
    noon = lambda day: day and datetime.datetime.combine(day, datetime.time(23, 59))
    for name, rows, columns in (
        ("customer", [(7, 2)], "c_custkey long, c_nationkey int"), ("supplier", [(5, 1)], "s_suppkey long, s_nationkey int"),
        ("orders", [(k, 7, noon(d)) for k, (d, _) in enumerate(both)], "o_orderkey long, o_custkey long, o_orderdate timestamp_ntz"),
        ("lineitem", [(k, 5, noon(a), 1.0, 1.0, 0.0) for k, (_, a) in enumerate(both)], "l_orderkey long, l_suppkey long, l_shipdate timestamp_ntz, l_extendedprice double, l_quantity double, l_discount double"),
    ):
        spark.createDataFrame(rows, columns).write.parquet(f"{tmp_path}/{name}.parquet")
    flights = graphs.flights(spark, str(tmp_path), most)
    wanted = {(1, 2, d, a) for d, a in both if d and a and d.year == 1997 and 1 <= (a - d).days <= most}
    assert len(wanted) > 20 and sorted((r.src, r.dst, *r.label) for r in flights.collect()) == sorted(wanted)
    assert re.search(r"Filter .*l_shipdate\S* >= 1997-01-02", flights._jdf.queryExecution().optimizedPlan().toString())
