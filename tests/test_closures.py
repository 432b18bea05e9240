"""Closure methods on Spark: one hand-made graph through all of them, refusals, edge cases and plan shapes."""

import pytest
from pyspark.sql import functions as F

from pathfold.functions import algebra as A
from pathfold.functions.properties import is_absorptive_graph, is_acyclic
from pathfold.operators import baselines, bounded, direct, growing, settle
from pathfold.operators.relation import fold_compose, fold_union, normalise, power
from pathfold.plans.planner import Statistics, choose, closure

FOUR = [(1, 2, 4), (1, 3, 2), (3, 2, 1), (2, 4, 5), (3, 4, 8), (4, 1, 7)]
WANTED = {(i + 1, j + 1): x for i, row in enumerate([[0, 3, 2, 8], [12, 0, 14, 5], [13, 1, 0, 6], [7, 10, 9, 0]]) for j, x in enumerate(row)}


def edges(spark, rows, kind="long"):
    return spark.createDataFrame(rows, f"src long, dst long, label {kind}")


def pairs(df):
    return {(r.src, r.dst): r.label for r in df.collect()}


@pytest.mark.parametrize("method", ["auto", "naive", "frontier", "semi_naive", "doubling", "pivot", "two_pass", "two_pass_tuples", "pivot_blocked", "settle", "settle_batched"])
def test_all_methods_agree(spark, method):
    e = edges(spark, FOUR)
    found = direct.pivot_blocked(e, A.shortest, block=2) if method == "pivot_blocked" else closure(e, A.shortest, method)
    assert pairs(found.df) == WANTED and found.meter.pairs == 16


def test_counting_needs_each_path_once(spark):
    e = edges(spark, FOUR[:-1])
    wanted = {(1, 1): 1, (1, 2): 6, (1, 3): 2, (1, 4): 46, (2, 2): 1, (2, 4): 5, (3, 2): 1, (3, 3): 1, (3, 4): 13, (4, 4): 1}
    for run in (growing.frontier, growing.doubling, growing.naive, direct.by_levels, direct.two_pass_tuples):
        assert pairs(run(e, A.parts_count).df) == wanted, run
    assert pairs(baselines.one_path(e, A.parts_count).df) != wanted


def test_refusals(spark):
    e = edges(spark, FOUR)
    for run in (growing.naive, growing.frontier, growing.doubling):
        with pytest.raises(growing.NonAbsorptiveGraphError):
            run(e, A.parts_count)
    with pytest.raises(growing.NotIdempotentError):
        growing.semi_naive(e, A.parts_count)
    with pytest.raises(settle.NotMaximizingError):
        settle.batched(e, A.critical)
    with pytest.raises(ValueError):
        direct.by_levels(e, A.parts_count)
    with pytest.raises(TypeError):
        normalise(spark.createDataFrame([(1, "a", 1)], "src long, dst string, label long"), A.shortest)


def test_rounds_grow_with_length_and_with_its_logarithm(spark):
    chain = edges(spark, [(i, i + 1, 1) for i in range(16)])
    assert growing.semi_naive(chain, A.shortest).meter.rounds == 17
    assert growing.doubling(chain, A.shortest).meter.rounds == 5  # the squared step is empty before a confirming round


def test_edge_cases(spark):
    messy = spark.createDataFrame([(1, 2, 5), (1, 2, 3), (None, 2, 1), (2, None, 1), (3, 3, 2)], "src long, dst long, label long")
    assert pairs(normalise(messy, A.shortest)) == {(1, 2): 3, (3, 3): 2}
    assert pairs(closure(messy, A.shortest, "semi_naive").df) == {(1, 1): 0, (2, 2): 0, (1, 2): 3, (3, 3): 0}
    none = edges(spark, [])
    for method in ("naive", "semi_naive", "doubling", "settle_batched", "two_pass_tuples"):
        assert closure(none, A.shortest, method).df.count() == 0
    assert fold_union(none, edges(spark, FOUR[:1]), A.shortest).count() == 1


def test_bounded_closures(spark):
    e = edges(spark, FOUR)
    one = spark.range(1, 2)
    assert pairs(bounded.closure_from(e, A.shortest, one).df) == {k: v for k, v in WANTED.items() if k[0] == 1}
    assert pairs(bounded.closure_from(e, A.shortest, None, one).df) == {k: v for k, v in WANTED.items() if k[1] == 1}
    assert bounded.set_to_set(e, A.shortest, one, spark.range(4, 5)).first().label == 8
    assert pairs(settle.from_sources(e, A.shortest, [1]).df) == {k: v for k, v in WANTED.items() if k[0] == 1}


def test_bounded_closures_of_every_kind(spark):
    """Sinks alone keep the order of chaining; cycles that add are eliminated on the part in reach; arguments are honoured."""
    e = edges(spark, FOUR)
    one, four = spark.range(1, 2), spark.range(4, 5)
    w = spark.createDataFrame([(a, b, (x, 1, [a, b])) for a, b, x in [(1, 2, 4), (2, 3, 5)]], "src long, dst long, label struct<value:long,hops:int,path:array<long>>")
    found = {r.src: list(r.label.path) for r in closure(w, A.with_witness(A.shortest), sinks=spark.range(3, 4)).df.collect()}
    assert found == {1: [1, 2, 3], 2: [2, 3], 3: [3]}
    assert pairs(closure(e, A.shortest, "pivot", sources=one).df) == {k: v for k, v in WANTED.items() if k[0] == 1}
    assert pairs(closure(e, A.shortest, sources=one, sinks=four).df) == {(1, 4): 8}
    plus = pairs(closure(e, A.shortest, sources=one, reflexive=False).df)
    assert plus == {**{k: v for k, v in WANTED.items() if k[0] == 1}, (1, 1): 15}
    with pytest.raises(ValueError):
        closure(e, A.shortest, "nonsense", sources=one)
    steps = edges(spark, [(1, 2, 0.5), (2, 1, 0.5), (2, 3, 0.5), (7, 8, 0.5)], "double")
    whole = pairs(direct.pivot(steps, A.visits).df)
    got = pairs(closure(steps, A.visits, sources=one).df)
    assert got == {k: v for k, v in whole.items() if k[0] == 1} and abs(got[1, 1] - 4 / 3) < 1e-9
    assert pairs(closure(steps, A.visits, sinks=spark.range(3, 4)).df) == {k: v for k, v in whole.items() if k[1] == 3}
    with pytest.raises(growing.NonAbsorptiveGraphError):  # the loop lies off the sink
        bounded.closure_from(steps, A.visits, None, spark.range(3, 4))
    parts = edges(spark, FOUR[:-1])
    assert pairs(closure(parts, A.parts_count, sinks=four).df) == {(1, 4): 46, (2, 4): 5, (3, 4): 13, (4, 4): 1}
    import datetime

    day = lambda k: datetime.date(2024, 1, k)
    legs = spark.createDataFrame([(1, 2, (day(1), day(2))), (2, 3, (day(3), day(4))), (3, 4, (day(2), day(9)))], "src long, dst long, label struct<dep:date,arr:date>")
    assert {(r.src, r.dst) for r in closure(legs, A.stopover_connections, sources=one).df.collect()} == {(1, 2), (1, 3)}
    assert {(r.src, r.dst) for r in closure(legs, A.stopover_connections, sinks=spark.range(3, 4)).df.collect()} == {(1, 3), (2, 3)}


@pytest.mark.parametrize("method", ["pivot", "two_pass", "two_pass_tuples", "semi_naive", "doubling", "settle"])
def test_whole_numbers_beyond_floats_stay_exact(spark, method):
    big = 2**53 + 1
    e = edges(spark, [(1, 2, big), (2, 3, 1), (1, 3, big + 3)])
    assert pairs(closure(e, A.shortest, method).df) == {(1, 1): 0, (2, 2): 0, (3, 3): 0, (1, 2): big, (2, 3): 1, (1, 3): big + 1}


def test_blocked_elimination_refuses_what_it_would_round(spark):
    with pytest.raises(OverflowError):
        direct.pivot_blocked(edges(spark, [(1, 2, 2**53 + 1)]), A.shortest)


def test_short_rounds_are_errors_and_bounds_on_hops_hold(spark):
    chain = edges(spark, [(k, k + 1, k + 1) for k in range(6)])
    with pytest.raises(growing.NotFinishedError):
        settle.batched(chain, A.shortest, most_rounds=2)
    assert pairs(growing.semi_naive(chain, A.shortest, max_hops=0).df) == {(k, k): 0 for k in range(7)}
    for run in (growing.naive, growing.frontier, growing.semi_naive):
        assert {b - a for a, b in pairs(run(chain, A.shortest, max_hops=2).df)} == {0, 1, 2}
        assert {b - a for a, b in pairs(run(chain, A.shortest, False, max_hops=2).df)} == {1, 2}
    assert {b - a for a, b in pairs(bounded.closure_from(chain, A.shortest, spark.range(1), max_hops=2).df)} == {0, 1, 2}


def test_labels_outside_the_domain_are_refused(spark):
    from pathfold.operators.relation import LabelDomainError

    for run in (settle.all_pairs, settle.batched, closure):
        with pytest.raises(LabelDomainError):
            run(edges(spark, [(1, 2, -4), (2, 1, 1)]), A.shortest)
    with pytest.raises(LabelDomainError):
        closure(edges(spark, [(1, 2, 1.5)], "double"), A.reliable)
    with pytest.raises(ValueError):
        A.custom("minus", F.min, lambda a, b: a - b, 0, A.INF, A.shortest.plus, lambda a, b: a - b, samples=[1.0, 2.0])
    assert A.custom("own", F.min, lambda a, b: a + b, 0, A.INF, A.shortest.plus, A.shortest.times, A.shortest.star, idempotent=True, absorptive=True, maximizing=True, samples=[1.0, 2.0]).maximizing


def test_tuples_in_one_task_are_counted_first(spark, monkeypatch):
    monkeypatch.setattr(direct, "TUPLE_LIMIT", 3)
    with pytest.raises(ValueError):
        closure(edges(spark, FOUR), A.shortest, "two_pass_tuples")


def test_components_share_buckets(spark):
    rows = [(c, i, i + 1, c + i) for c in range(40) for i in range(3)]
    e = spark.createDataFrame(rows, "component long, src long, dst long, label long")
    for method in ("two_pass_tuples", "pivot", "settle"):
        found = {(r.component, r.src, r.dst): r.label for r in closure(e, A.shortest, method, component="component").df.collect()}
        assert len(found) == 40 * 10 and all(found[c, 0, 3] == 3 * c + 3 for c in range(40))


def test_planner_falls_back_where_a_cycle_adds(spark):
    loop = edges(spark, [(1, 2, 0.5), (2, 1, 0.5)], "double")
    assert abs(pairs(closure(loop, A.visits).df)[1, 1] - 4 / 3) < 1e-9
    assert pairs(closure(edges(spark, FOUR[:-1]), A.parts_count).df)[1, 4] == 46


def test_blocks_join_without_all_pairs_where_the_panel_is_large(spark):
    left = spark.createDataFrame([(0, b"a"), (1, b"b")], "bi int, left binary")
    right = spark.createDataFrame([(0, b"x"), (2, b"y")], "bj int, right binary")
    small, large = (direct._block_pairs(left, right, 100, limit) for limit in (10**6, 10))
    assert "CartesianProduct" not in large._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastNestedLoopJoin" in small._jdf.queryExecution().executedPlan().toString()
    assert {(r.bi, r.bj) for r in small.collect()} == {(r.bi, r.bj) for r in large.collect()} == {(0, 0), (0, 2), (1, 0), (1, 2)}


def test_a_stopped_stream_goes_on(spark, tmp_path):
    from pathfold.streaming.edges import incremental_closure

    rows = FOUR
    for k, part in enumerate((rows[:2], rows[2:4])):
        edges(spark, part).coalesce(1).write.parquet(f"file://{tmp_path}/in/b{k}")
    run = lambda: incremental_closure(spark.readStream.schema("src long, dst long, label long").parquet(f"file://{tmp_path}/in/*"), A.shortest, "src long, dst long, label long", f"file://{tmp_path}/v", f"file://{tmp_path}/m")
    run()
    edges(spark, rows[4:]).coalesce(1).write.parquet(f"file://{tmp_path}/in/b2")
    assert pairs(run()) == WANTED


def test_properties_and_choice(spark):
    assert is_acyclic(edges(spark, FOUR[:-1])) and not is_acyclic(edges(spark, FOUR))
    assert is_absorptive_graph(edges(spark, FOUR), A.widest) and not is_absorptive_graph(edges(spark, FOUR), A.parts_count)
    assert choose(A.shortest, Statistics(100, 500)).method == "settle"
    assert choose(A.shortest, Statistics(10**7, 10**8)).method == "doubling"
    assert choose(A.parts_count, Statistics(10**7, 10**8, True, 5)).method == "doubling"
    assert choose(A.critical, Statistics(0, 0), component="k").method == "two_pass_tuples"
    assert choose(A.visits, Statistics(50, 100, False, 0)).method == "pivot"
    assert choose(A.visits, Statistics(10**6, 10**7, False, 0)).method == "pivot_blocked"


def test_composition_is_partially_aggregated_and_has_no_cartesian_product(spark):
    plan = fold_compose(edges(spark, FOUR), edges(spark, FOUR), A.shortest)._jdf.queryExecution().executedPlan().toString()
    assert "partial_min" in plan and "CartesianProduct" not in plan


def test_incremental_closure_equals_batch(spark):
    from pathfold.streaming.edges import add_edges

    known = growing.doubling(edges(spark, FOUR[:3]), A.shortest).df
    assert pairs(add_edges(known, edges(spark, FOUR[3:]), A.shortest)) == WANTED


def test_dedup_keeps_events_out_of_time_order(spark, tmp_path):
    import datetime
    import os

    import pyarrow as pa
    import pyarrow.parquet as pq

    from pathfold.streaming.edges import deduplicated

    (tmp_path / "events.parquet").mkdir()
    for k in range(4):  # later files hold earlier days
        days = [datetime.datetime(2024, 1, 20 - 5 * k, h) for h in range(3)]
        path = tmp_path / "events.parquet" / f"part-{k}.parquet"
        pq.write_table(pa.table({"event_id": [10 * k, 10 * k + 1, 10 * k + 2], "user_id": [1, 2, 3], "ts": pa.array(days, pa.timestamp("us"))}), path)
        os.utime(path, (1_700_000_000 + 60 * k,) * 2)
    found = deduplicated(spark, str(tmp_path)).collect()
    assert sorted(r.event_id for r in found) == [10 * k + j for k in range(4) for j in range(3)]


def test_recursive_sql(spark):
    found = baselines.recursive_sql(edges(spark, FOUR[:-1]), "sum", "r.label * e.label", 5)
    assert pairs(found)[1, 4] == 46


def test_listed_paths_have_no_length_bound(spark):
    chain = edges(spark, [(k, k + 1, k) for k in range(45)])
    found = baselines.enumerate_then_fold(chain, lambda a, b: a + b, F.avg)
    assert pairs(found) == {(i, j): sum(range(i, j)) for i in range(45) for j in range(i + 1, 46)}
    two = baselines.enumerate_then_fold(edges(spark, [(1, 2, 1), (1, 3, 4), (2, 4, 1), (3, 4, 4)]), lambda a, b: a + b, F.avg)
    assert pairs(two)[1, 4] == 5
    with pytest.raises(growing.NonAbsorptiveGraphError):
        baselines.enumerate_then_fold(edges(spark, FOUR), lambda a, b: a + b, F.avg)
    assert baselines.enumerate_then_fold(edges(spark, []), lambda a, b: a + b, F.avg).count() == 0


def test_condensed_components(spark):
    e = edges(spark, [(1, 2, 1), (2, 1, 1), (2, 3, 1)])
    assert {(r.src, r.dst) for r in baselines.condense_scc(e).collect()} == {(1, 1), (1, 2), (2, 1), (2, 2), (1, 3), (2, 3), (3, 3)}


def test_scratch_goes_to_the_shared_folder(spark):
    from pathfold.runtime import cut

    df, path = cut(spark.range(3).withColumn("x", F.lit(1)))
    assert df.count() == 3 and path.rpartition("/")[2].startswith("cut-")


@pytest.mark.parametrize("alg", [A.shortest, A.parts_count], ids=["cyclic", "counting"])
def test_more_tuples_than_a_task_holds_are_closed_in_slices(spark, monkeypatch, alg):
    """two_pass_tuples refused the whole bill of materials at 1 GB."""
    rows = [(i // 4, i, 1 + i % 5) for i in range(4, 60)] + [(i // 6, i, 1 + i % 3) for i in range(6, 60)]
    rows += [(50, 3, 2), (7, 7, 1)] if alg is A.shortest else []
    wanted = pairs(direct.two_pass_tuples(edges(spark, rows), alg).df)
    monkeypatch.setattr(direct, "TUPLE_LIMIT", len(set((i, j) for i, j, _ in rows)) - 1 if alg is A.parts_count else 10**6)
    monkeypatch.setattr(direct, "SLICE_TUPLES", 12)
    found = direct.two_pass_tuples(edges(spark, rows), alg) if alg is A.parts_count else direct._by_slices(normalise(edges(spark, rows), alg), alg, False, True, len(rows))
    assert pairs(found.df) == wanted and found.meter.pairs == len(wanted)


def test_recursive_sql_has_no_bound_on_walks(spark):
    """Spark stops a recursion at a million rows."""
    kept = spark.conf.get(baselines.ROW_LIMIT)
    spark.conf.set(baselines.ROW_LIMIT, "5")
    try:
        found = pairs(baselines.recursive_sql(edges(spark, [(i, i + 1, 2) for i in range(8)]), "sum", "r.label * e.label", 10))
        assert len(found) == 36 and found[0, 8] == 2**8 and spark.conf.get(baselines.ROW_LIMIT) == "5"
    finally:
        spark.conf.set(baselines.ROW_LIMIT, kept)


@pytest.mark.parametrize("unfolded", [3, 64])
def test_frontier_folds_lengths_once(spark, monkeypatch, unfolded):
    """known pairs were written anew for every length; a cycle that adds nothing still ends."""
    written, plain = [], growing._Run.keep
    monkeypatch.setattr(growing, "UNFOLDED", unfolded)
    monkeypatch.setattr(growing._Run, "keep", lambda run, df: (written.append(1), plain(run, df))[1])
    e = edges(spark, [(i, i + k, i + k) for i in range(6) for k in (1, 2)])
    found = growing.frontier(e, A.critical)
    assert pairs(found.df) == pairs(direct.pivot(e, A.critical).df)
    assert unfolded < 64 or len(written) == found.meter.rounds + 1
    if unfolded < 64:
        still = edges(spark, [(1, 2, 0), (2, 1, 0), (2, 3, 5)])
        assert pairs(growing.frontier(still, A.critical).df) == {(1, 1): 0, (1, 2): 0, (1, 3): 5, (2, 1): 0, (2, 2): 0, (2, 3): 5, (3, 3): 0}
