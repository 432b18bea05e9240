"""Every registered query of the engine itself: methods, baselines, measures, workloads and the surrounding operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import PandasUDFType, pandas_udf, udtf

from pathfold.functions import algebra as A
from pathfold.functions.properties import levels
from pathfold.operators import baselines, bounded, direct, growing, settle
from pathfold.operators.relation import fold_compose, fold_union, identity, normalise, power, products, row
from pathfold.plans import meter, oracles as O
from pathfold.plans.planner import choose, closure, statistics
from pathfold.runtime import cut, fresh_path, load
from pathfold.sources import files, graphs as G
from pathfold.streaming import edges as S

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def take(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return take


def method(key: str, graph, run, sql: str, digits: int | None = None) -> None:
    """Register a closure method on a graph against one oracle."""

    def f(spark: SparkSession, d: str) -> DataFrame:
        df = run(graph(spark, d)).df.select("src", "dst", "label")
        return df.withColumn("label", F.round("label", digits)) if digits else df

    query(sql, key)(f)


def one(name):
    return lambda s, d: G.one_label(G.lane30(s, d), name)


CLOSE = lambda alg, how="auto", **o: lambda e: closure(e, alg, how, **o)
for key, how in {"shortest_lanes": "auto", "grow_naive_lanes": "naive", "grow_semi_naive_lanes": "semi_naive", "grow_doubling_lanes": "doubling", "pivot_minplus_lanes": "pivot", "two_pass_lanes": "two_pass", "two_pass_tuples_lanes": "two_pass_tuples", "pivot_blocked_lanes": "pivot_blocked", "settle_lanes": "settle", "settle_batched_lanes": "settle_batched"}.items():
    method(key, G.lane, CLOSE(A.shortest, how), O.SHORTEST)
for key, how in {"widest_lanes": "auto", "grow_frontier_widest": "frontier", "settle_batched_widest": "settle_batched"}.items():
    method(key, one("cap"), CLOSE(A.widest, how), O.WIDEST)
for key, how in {"reliable_lanes": "auto", "two_pass_reliable": "two_pass", "settle_reliable": "settle"}.items():
    method(key, one("rel"), CLOSE(A.reliable, how), O.RELIABLE, 9)
method("likely_steps", G.steps, CLOSE(A.reliable), O.LIKELY, 9)
for key, how in {"bom_counts": "auto", "grow_naive_bom": "naive", "grow_frontier_bom": "frontier", "grow_doubling_bom": "doubling", "two_pass_tuples_bom": "two_pass_tuples", "levels_bom": "by_levels"}.items():
    method(key, G.bom, CLOSE(A.parts_count, how), O.BOM_COUNTS)
for key, how in {"closure_auto_steps_visits": "auto", "pivot_steps_visits": "pivot", "two_pass_steps_visits": "two_pass", "two_pass_tuples_steps_visits": "two_pass_tuples", "visits_steps": "pivot"}.items():
    method(key, G.steps, CLOSE(A.visits, how), O.VISITS, 4)
for key, how in {"critical_orders": "auto", "two_pass_tuples_orders": "two_pass_tuples", "pivot_orders": "pivot"}.items():
    method(key, G.pert, CLOSE(A.critical, how, component="component"), O.CRITICAL)
method("grow_doubling_orders", G.pert, CLOSE(A.critical, "doubling"), O.CRITICAL)
method("widest_similarity", G.similar, CLOSE(A.widest, "by_thresholds", reflexive=False), O.SIMILARITY)
for key, graph, alg, sql, digits, o in (
    ("lanes", G.lane, A.shortest, O.SHORTEST, None, {}), ("widest", one("cap"), A.widest, O.WIDEST, None, {}), ("reliable", one("rel"), A.reliable, O.RELIABLE, 9, {}),
    ("bom", G.bom, A.parts_count, O.BOM_COUNTS, None, {}), ("orders", G.pert, A.critical, O.CRITICAL, None, {"component": "component"}),
    ("geo", G.geo, A.parts_count, O.layered(O.GEO, O.SUM, O.MULTIPLY, 4, "1::BIGINT"), None, {}), ("similarity", G.similar, A.widest, O.SIMILARITY, None, {"reflexive": False}),
):
    method(f"closure_auto_{key}", graph, CLOSE(alg, **o), sql, digits)
method("settle_batched_similarity", lambda s, d: G.similar(s, d).withColumn("label", F.expr("label div 50")), CLOSE(A.widest, "settle_batched", reflexive=False), O.of(O.SIMILARITY, "src, dst, label // 50 AS label FROM it WHERE src <> dst"))
method("geo_rollup", G.geo, CLOSE(A.parts_count, "frontier"), O.layered(O.GEO, O.SUM, O.MULTIPLY, 4, "1::BIGINT"))


def reach(key: str, run, sql: str = O.REACH) -> None:
    query(sql, key)(lambda s, d: run(G.handoff(s, d).select("src", "dst", "label")).select("src", "dst"))


reach("tc_handoff", lambda e: baselines.transitive_closure(e))
reach("grow_semi_naive_handoff", lambda e: growing.semi_naive(e, A.reachability).df)
reach("grow_doubling_handoff", lambda e: growing.doubling(e, A.reachability, False).df, O.REACH_PLUS)
reach("pivot_boolean_handoff", lambda e: direct.pivot(e, A.reachability).df)
reach("two_pass_boolean_handoff", lambda e: direct.two_pass(e, A.reachability, star=False).df)
reach("pivot_blocked_handoff", lambda e: direct.pivot_blocked(e, A.reachability, block=64).df)
reach("one_path_handoff", lambda e: baselines.one_path(e, A.reachability).df)
reach("closure_auto_handoff", lambda e: closure(e, A.reachability).df)
reach("scc_handoff", lambda e: baselines.condense_scc(e))


@query(O.layered(O.BOM, O.SUM, O.MULTIPLY, 20, None))
def recursive_sql_bom(s, d):
    e, _ = cut(G.bom(s, d), "edges")
    return baselines.recursive_sql(e, "sum", "r.label * e.label", 20)


@query(O.layered(O.LANE, "min(label)", O.ADD, 3, "0"))
def k_hop_lanes(s, d):
    return growing.frontier(G.lane(s, d), A.shortest, max_hops=3).df


@query(O.of(O.BOM_COUNTS, "dst, label FROM it WHERE src = 1"))
def bom_one_part(s, d):
    return bounded.closure_from(G.bom(s, d), A.parts_count, s.range(1, 2)).df.select("dst", "label")


@query(f"SELECT src, sum(label * round(p_retailprice * 100)::BIGINT)::BIGINT AS cents FROM ({O.BOM_COUNTS}) it JOIN part ON dst = p_partkey GROUP BY src")
def bom_cost(s, d):
    """The rolled-up price of every part and assembly of the bill of materials, in whole cents."""
    found = closure(G.bom(s, d), A.parts_count).df
    return found.join(load(s, d, "part"), F.col("dst") == F.col("p_partkey")).groupBy("src").agg(F.sum(F.col("label") * F.round(F.col("p_retailprice") * 100).cast("long")).alias("cents"))


def _times(df: DataFrame) -> DataFrame:
    return df.select("src", "dst", F.col("label.dep").cast("string").alias("dep"), F.col("label.arr").cast("string").alias("arr"))


query(O.connecting(120, "r.arr = e.dep"), "flights_exact")(lambda s, d: _times(growing.semi_naive(G.flights(s, d, 120), A.exact_connections, False).df))
query(O.connecting(30, "r.arr < e.dep"), "flights_stopover")(lambda s, d: _times(closure(G.flights(s, d), A.stopover_connections, "semi_naive").df))
query(O.connecting(30, "r.arr < e.dep"), "flights_stopover_frontier")(lambda s, d: _times(growing.frontier(G.flights(s, d), A.stopover_connections, False).df))
query(O.connecting(30, "r.arr < e.dep"), "flights_stopover_direct")(lambda s, d: _times(direct.two_pass_tuples(G.flights(s, d), A.stopover_connections, star=True, reflexive=False).df))
query(O.connecting(30, "e.dep - r.arr BETWEEN 1 AND 30"), "flights_stopover_bounded")(lambda s, d: _times(growing.semi_naive(G.flights(s, d), A.stopover_between(1, 30), False).df))


query(O.connecting(30, "r.arr < e.dep"), "closure_auto_flights")(lambda s, d: _times(closure(G.flights(s, d), A.stopover_connections).df))
query(O.of(O.connecting(30, "r.arr < e.dep"), "src, dst, dep, arr FROM it WHERE src = 3"), "flights_from_nation")(lambda s, d: _times(closure(G.flights(s, d), A.stopover_connections, sources=s.range(3, 4)).df))
query(O.of(O.connecting(30, "r.arr < e.dep"), "src, dst, dep, arr FROM it WHERE dst = 3"), "flights_to_nation")(lambda s, d: _times(closure(G.flights(s, d), A.stopover_connections, sinks=s.range(3, 4)).df))


def _path(df: DataFrame) -> DataFrame:
    return df.select("src", "dst", F.array_join(F.transform("label", lambda v: v.cast("string")), ">").alias("path"))


@query(O.SIMPLE3)
def simple_paths_lanes(s, d):
    e = G.lane30(s, d).select("src", "dst", F.array(F.col("src").cast("long"), F.col("dst").cast("long")).alias("label"))
    return _path(growing.semi_naive(e, A.simple_paths, False, max_hops=3).df)


@query(f"""WITH RECURSIVE {O.TURN}, r AS (SELECT conv_id, src, dst, [src, dst] AS path FROM e UNION ALL SELECT r.conv_id, r.src, e.dst, list_append(path, e.dst) FROM r JOIN e ON r.conv_id = e.conv_id AND r.dst = e.src)
SELECT conv_id, src, dst, array_to_string(path, '>') AS path FROM r""")
def simple_paths_small(s, d):
    e = G.turns(s, d).select("component", F.col("turn").alias("src"), F.col("next").alias("dst"), F.array("turn", "next").alias("label"))
    df = direct.two_pass_tuples(e, A.simple_paths, component="component", reflexive=False).df
    return df.select(F.col("component").alias("conv_id"), "src", "dst", F.array_join(F.transform("label", lambda v: v.cast("string")), ">").alias("path"))


@query(f"WITH RECURSIVE {O.STEPS}, {O.PAIRS} SELECT a AS src, b AS dst, 'infinity'::DOUBLE AS label, true AS growing_refused FROM r")
def critical_cyclic_direct(s, d):
    """A cycle that adds: growing refuses, elimination gives infinity."""
    e = G.steps(s, d).select("src", "dst", F.col("n").cast("double").alias("label"))
    try:
        growing.semi_naive(e, A.critical)
        refused = False
    except growing.NonAbsorptiveGraphError:
        refused = True
    return direct.pivot(e, A.critical).df.withColumn("growing_refused", F.lit(refused))


query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE src = 3"), "single_source_lanes")(lambda s, d: settle.from_sources(G.lane(s, d), A.shortest, [3]).df)
query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE dst = 3"), "single_sink_lanes")(lambda s, d: bounded.closure_from(G.lane(s, d), A.shortest, None, s.range(3, 4)).df)


query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE src = 3"), "bounded_pivot_lanes")(lambda s, d: closure(G.lane(s, d), A.shortest, "pivot", sources=s.range(3, 4)).df)
method("visits_from_type", G.steps, lambda e: closure(e, A.visits, sources=e.sparkSession.createDataFrame([("view",)], "v string")), O.of(O.VISITS, "src, dst, label FROM it WHERE src = 'view'"), 4)


@query(f"SELECT min(label) AS label FROM ({O.SHORTEST}) it JOIN nation a ON a.n_nationkey = src JOIN nation b ON b.n_nationkey = dst WHERE a.n_regionkey = 0 AND b.n_regionkey = 1")
def set_to_set_lanes(s, d):
    n = load(s, d, "nation")
    return bounded.set_to_set(G.lane(s, d), A.shortest, n.where("n_regionkey = 0").select("n_nationkey"), n.where("n_regionkey = 1").select("n_nationkey"))


@query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE dst = (src * 7) % 25"))
def pair_list_lanes(s, d):
    return bounded.pairs(G.lane(s, d), A.shortest, s.range(25).select(F.col("id").cast("int").alias("src"), ((F.col("id") * 7) % 25).cast("int").alias("dst")))


@query(O.MULTI)
def multi_label_lanes(s, d):
    return growing.semi_naive(G.lane30(s, d), A.product(cost=A.shortest, cap=A.widest, rel=A.reliable)).df.withColumn("rel", F.round("rel", 9))


def _witness_edges(s, d):
    return G.lane(s, d).select("src", "dst", F.struct(F.col("label").alias("value"), F.lit(1).alias("hops"), F.array("src", "dst").alias("path")).alias("label"))


def _fitting(df):
    p = F.col("label.path")
    return df.select("src", "dst", F.col("label.value").alias("cost"), ((F.element_at(p, 1) == F.col("src")) & (F.element_at(p, -1) == F.col("dst")) & (F.size(p) == F.col("label.hops") + 1)).alias("path_fits"))


@query(O.of(O.SHORTEST, "src, dst, label AS cost, true AS path_fits FROM it"))
def witness_lanes(s, d):
    """One cheapest path per pair; its ends must be the pair's."""
    return _fitting(growing.semi_naive(_witness_edges(s, d), A.with_witness(A.shortest)).df)


@query(O.of(O.SHORTEST, "src, dst, label AS cost, true AS path_fits FROM it WHERE dst = 3"))
def single_sink_witness(s, d):
    """Paths grow at their beginning, so they run from the source to the sink."""
    return _fitting(closure(_witness_edges(s, d), A.with_witness(A.shortest), sinks=s.range(3, 4).select(F.col("id").cast("int"))).df)


def _turns(s, d):
    return G.turns(s, d).select("component", F.col("turn").alias("src"), F.col("next").alias("dst"), "label")


query(O.TURNS, "settle_turns")(lambda s, d: settle.all_pairs(_turns(s, d), A.shortest, component="component").df.withColumnRenamed("component", "conv_id"))


@query(O.TURNS)
def doc_turn_span(s, d):
    found = growing.doubling(G.turns(s, d).select("src", "dst", "label"), A.shortest).df
    return found.select("src.conv_id", F.col("src.turn").alias("src"), F.col("dst.turn").alias("dst"), "label")


@query(f"""WITH RECURSIVE {O.TURN}, r AS (SELECT conv_id, src, dst, label FROM e UNION ALL SELECT r.conv_id, r.src, e.dst, r.label + e.label FROM r JOIN e ON r.conv_id = e.conv_id AND r.dst = e.src)
SELECT conv_id, src, dst, label::DOUBLE AS label FROM r""")
def fold_without_distributivity(s, d):
    """Average over paths of their sums: averaging does not distribute, so paths are listed first."""
    df = baselines.enumerate_then_fold(G.turns(s, d), lambda a, b: a + b, F.avg)
    return df.select("src.conv_id", F.col("src.turn").alias("src"), F.col("dst.turn").alias("dst"), "label")


# --- the basic operators


def _halves(s, d):
    return G.one_label(G.lane30(s, d, 1996), "cost"), G.one_label(G.lane30(s, d, 1997), "cost")


HALVES = f"{O.SHIP}, a AS (SELECT src, dst, cost AS label FROM ({O.year_lane(1996)})), b AS (SELECT src, dst, cost AS label FROM ({O.year_lane(1997)}))"
COMPOSED = f"WITH {HALVES} SELECT a.src, b.dst, min(a.label + b.label) AS label FROM a JOIN b ON a.dst = b.src GROUP BY ALL"
query(f"WITH {HALVES} SELECT src, dst, min(label) AS label FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY ALL", "op_union")(lambda s, d: fold_union(*_halves(s, d), A.shortest))
query(COMPOSED, "op_compose")(lambda s, d: fold_compose(*_halves(s, d), A.shortest))
query(f"WITH {O.LANE} SELECT v AS src, v AS dst, 0::BIGINT AS label FROM (SELECT src AS v FROM e UNION SELECT dst FROM e)", "op_identity")(lambda s, d: identity(G.lane(s, d), A.shortest))
query(f"WITH {O.LANE} SELECT x.src, y.dst, min(x.label + y.label) AS label FROM e x JOIN e y ON x.dst = y.src GROUP BY ALL", "op_power2")(lambda s, d: power(G.lane(s, d), A.shortest, 2))
query(f"WITH {O.SHIP} SELECT src, dst, min(cents) AS label FROM ship GROUP BY ALL", "op_normalise")(lambda s, d: normalise(G.shipments(s, d).select("src", "dst", F.round(F.col("price") * 100).cast("long").alias("label")), A.shortest))
query(f"WITH {HALVES}, u AS (SELECT src, dst, min(label) AS label FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY ALL) SELECT u.src, b.dst, min(u.label + b.label) AS label FROM u JOIN b ON u.dst = b.src GROUP BY ALL", "union_compose")(
    lambda s, d: fold_compose(fold_union(*_halves(s, d), A.shortest), _halves(s, d)[1], A.shortest)
)
for hint in ("broadcast", "merge", "shuffle_hash"):
    query(COMPOSED, f"join_{hint}_lanes")(lambda s, d, hint=hint: fold_compose(*_halves(s, d), A.shortest, hint=hint))


def _one_row(s, **values):
    return s.range(1).select(*[F.lit(v).alias(k) for k, v in values.items()])


query("SELECT true AS acyclic", "acyclic_bom")(lambda s, d: _one_row(s, acyclic=levels(G.bom(s, d))[1]))
query(f"WITH RECURSIVE {O.HANDOFF}, {O.PAIRS} SELECT count(*) = 0 AS acyclic FROM r WHERE a = b", "acyclic_handoff")(lambda s, d: _one_row(s, acyclic=levels(G.handoff(s, d))[1]))


# --- measures

PERMITTED = {"naive": growing.naive, "frontier": growing.frontier, "semi_naive": growing.semi_naive, "doubling": growing.doubling, "pivot": direct.pivot, "two_pass": direct.two_pass, "two_pass_tuples": direct.two_pass_tuples, "settle": settle.all_pairs, "settle_batched": settle.batched}


@query(O.of(O.SHORTEST, f"src, dst, label, {len(PERMITTED)}::BIGINT AS methods FROM it"))
def method_matrix(s, d):
    """Pairs with the label that every permitted method gives, and how many gave it."""
    e, _ = cut(G.lane(s, d), "edges")
    all_ = None
    for run in PERMITTED.values():
        df = run(e, A.shortest).df.select("src", "dst", "label")
        all_ = df if all_ is None else all_.unionByName(df)
    return all_.groupBy("src", "dst", "label").agg(F.count("*").alias("methods"))


GROW, TASK = ("naive", "frontier", "doubling"), ("pivot", "two_pass", "two_pass_tuples")
#: Graph, algebra, digits, component and methods; matrices and settlement only where the graph or its components stay small at every scale.
GRAPHS = {
    "lane30_cap": (one("cap"), A.widest, None, None, (*GROW, "semi_naive", *TASK, "pivot_blocked", "settle", "settle_batched"), O.WIDEST),
    "lane30_rel": (one("rel"), A.reliable, 9, None, (*GROW, "semi_naive", *TASK, "settle", "settle_batched"), O.RELIABLE),
    "bom": (G.bom, A.parts_count, None, None, (*GROW, "two_pass_tuples", "by_levels"), O.BOM_COUNTS),
    "orders": (G.pert, A.critical, None, "component", TASK, O.CRITICAL),
    "orders_grown": (G.pert, A.critical, None, None, ("frontier", "semi_naive", "doubling"), O.CRITICAL),
    "steps": (G.steps, A.visits, 4, None, (*TASK, "pivot_blocked"), O.VISITS),
    "geo": (G.geo, A.parts_count, None, None, (*GROW, "by_levels"), O.layered(O.GEO, O.SUM, O.MULTIPLY, 4, "1::BIGINT")),
}


def _runs(s, d, name: str) -> list:
    """The graph closed by every method that fits it."""
    graph, alg, _, component, methods, _ = GRAPHS[name]
    edges, _ = cut(graph(s, d), "edges")
    return [closure(edges, alg, how, component=component) for how in methods]


def _matrix(s, d, name: str) -> DataFrame:
    """As `method_matrix` for another graph and algebra."""
    label, digits, every = F.col("label").cast("double"), GRAPHS[name][2], None
    for found in _runs(s, d, name):
        df = found.df.select("src", "dst", (F.round(label, digits) if digits else label).alias("label"))
        every = df if every is None else every.unionByName(df)
    return every.groupBy("src", "dst", "label").agg(F.count("*").alias("methods"))


def _costs(s, d, name: str) -> DataFrame:
    """Rounds, operations and pairs of every method on the graph; no SQL knows a method's operations."""
    meters = [found.meter for found in _runs(s, d, name)]
    for m, how in zip(meters, GRAPHS[name][4], strict=True):
        m.graph, m.method = name, how
    return meter.report(s, meters).drop("seconds")


for name, (*_, methods, sql) in GRAPHS.items():
    query(O.of(sql, f"src, dst, label::DOUBLE AS label, {len(methods)}::BIGINT AS methods FROM it"), f"method_matrix_{name}")(lambda s, d, name=name: _matrix(s, d, name))
    query(None, f"cost_table_{name}")(lambda s, d, name=name: _costs(s, d, name))


SIZES = {"chain": (4, 8, 16, 32), "clique": (4, 8, 16)}


def _cost_graph(s, kind: str, n: int) -> DataFrame:
    if kind == "chain":
        return s.range(n).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1).cast("long").alias("label"))
    v = s.range(n)
    return v.select(F.col("id").alias("src")).crossJoin(v.select(F.col("id").alias("dst"))).where("src <> dst").withColumn("label", F.lit(1).cast("long"))


@query(O.COSTS)
def cost_table(s, d):
    """Products (and rounds, where there are rounds) of the methods over growing chains and cliques: the closed forms that the methods' bounds predict."""
    every = None
    for kind, sizes in SIZES.items():
        for n in sizes:
            e = _cost_graph(s, kind, n).withColumn("graph", F.lit(f"{kind}{n}"))
            every = e if every is None else every.unionByName(e)
    every, _ = cut(every, "cost-graphs")
    out = None
    for name in ("pivot", "two_pass", "settle"):  # one run for all graphs, each a component
        shown = F.col("times").alias("products") if name != "settle" else F.col("settled").alias("products")
        per = direct.by_component(every, A.shortest, name, "graph", star=False, reflexive=name == "settle").costs
        df = per.select(F.col("component").alias("graph"), F.lit(name).alias("method"), shown, F.lit(1).cast("long").alias("rounds"))
        out = df if out is None else out.unionByName(df)
    rows = []
    for name, run, largest in (("naive", growing.naive, 8), ("frontier", growing.frontier, 16), ("doubling", growing.doubling, 32)):
        for n in SIZES["chain"]:
            if n <= largest:
                m = run(_cost_graph(s, "chain", n), A.shortest).meter
                rows.append((f"chain{n}", name, m.times_ops, m.rounds))
    return out.unionByName(s.createDataFrame(rows, "graph string, method string, products long, rounds long"))


@query()
def page_fault_table(s, d):
    """Faults by row and by column order on part classes by order classes: the cells with most line items, up to each density. No SQL knows the pager."""
    n, densities = 200, (0.002, 0.005, 0.01, 0.05)
    cells = load(s, d, "lineitem").groupBy((F.col("l_partkey") % n).alias("i"), (F.col("l_orderkey") % n).alias("j")).agg(F.count("*").alias("c"))  # n * n at most
    ranked = [(r.i, r.j) for r in cells.orderBy(F.desc("c"), "i", "j").limit(round(max(densities) * n * n)).collect()]
    rows = [(x, o, meter.page_faults_of(o, meter.densest(ranked, n, x), 20)) for x in densities for o in ("column", "row")]
    return s.createDataFrame(rows, "density double, access string, faults long")


@query(O.PLANS)
def plan_table(s, d):
    """What the planner picks per graph and why."""
    rows = []
    for name, graph, alg, component in (("lane", G.lane, A.shortest, None), ("bom", G.bom, A.parts_count, None), ("orders", G.pert, A.critical, "component"), ("steps", G.steps, A.visits, None), ("flight", G.flights, A.stopover_connections, None)):
        p = choose(alg, statistics(graph(s, d), alg), component)
        rows.append((name, alg.name, p.method, p.reason))
    return s.createDataFrame(rows, "graph string, algebra string, method string, reason string")


# --- sources, sinks and the operators around the closure

for fmt in ("csv", "json", "orc"):

    def roundtrip(s, d, fmt=fmt):
        path = fresh_path(s, f"edges-{fmt}")
        files.save_edges(G.lane(s, d), path, fmt)
        return normalise(files.edge_list(s, path, fmt, "src int, dst int, label long"), A.shortest)

    query(f"WITH {O.LANE} SELECT src, dst, label FROM e", f"scan_{fmt}_roundtrip")(roundtrip)


@query(f"SELECT it.src, it.dst, it.label FROM ({O.SHORTEST}) it JOIN nation ON src = n_nationkey WHERE n_regionkey = 2")
def sink_partitioned(s, d):
    path = fresh_path(s, "closure-by-region")
    found = closure(G.lane(s, d), A.shortest, "semi_naive").df.join(load(s, d, "nation"), F.col("src") == F.col("n_nationkey")).select("src", "dst", "label", "n_regionkey")
    files.save_edges(found, path, partition_by="n_regionkey")
    return s.read.schema("src int, dst int, label long, n_regionkey int").parquet(path).where("n_regionkey = 2").select("src", "dst", "label")


def _lanes(s, d):
    return closure(G.lane(s, d), A.shortest, "settle").df


query(O.REACH_PLUS, "proj_endpoints")(lambda s, d: baselines.transitive_closure(G.handoff(s, d), False))
query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE src = 5"), "filter_row")(lambda s, d: row(_lanes(s, d), 5))
query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE src > dst"), "filter_below_diagonal")(lambda s, d: _lanes(s, d).where("src > dst"))
query(f"WITH {O.KNN} SELECT src, dst, label FROM e WHERE src < dst", "join_cross_vectors")(lambda s, d: G.similar(s, d).where("src < dst"))


def _legs(s, d, on):
    f = G.flights(s, d)
    j = f.alias("a").join(f.alias("b"), (F.col("a.dst") == F.col("b.src")) & on(F.col("a.label"), F.col("b.label")))
    return _times(j.select(F.col("a.src"), F.col("b.dst"), F.struct(F.col("a.label.dep").alias("dep"), F.col("b.label.arr").alias("arr")).alias("label")).distinct())


LEGS = f"WITH {O.flights(30)} SELECT DISTINCT a.src, b.dst, a.dep::VARCHAR AS dep, b.arr::VARCHAR AS arr FROM e a JOIN e b ON a.dst = b.src AND "
query(LEGS + "a.arr < b.dep", "join_range_stopover")(lambda s, d: _legs(s, d, lambda x, y: x["arr"] < y["dep"]))
query(LEGS + "b.dep - a.arr BETWEEN 1 AND 30", "join_interval_stopover")(lambda s, d: _legs(s, d, lambda x, y: F.datediff(y["dep"], x["arr"]).between(1, 30)))


@query(f"WITH {O.flights(30)} SELECT a.src, a.dst, a.arr::VARCHAR AS arr, min(b.dep)::VARCHAR AS next_dep FROM e a LEFT JOIN e b ON a.dst = b.src AND b.dep > a.arr GROUP BY a.src, a.dst, a.arr")
def join_asof_next_flight(s, d):
    """Arrivals and departures of a nation in one order; the next departure is carried back to each arrival."""
    f = _times(G.flights(s, d))
    marks = f.select(F.col("dst").alias("at"), F.col("arr").alias("t"), F.lit(1).alias("kind"), "src", "dst").unionByName(f.select(F.col("src").alias("at"), F.col("dep").alias("t"), F.lit(0).alias("kind"), F.lit(None).cast("int").alias("src"), F.lit(None).cast("int").alias("dst")))
    # departures on the arrival's day sort before it, so only later ones follow
    w = Window.partitionBy("at").orderBy("t", "kind").rowsBetween(1, Window.unboundedFollowing)
    nxt = F.first(F.when(F.col("kind") == 0, F.col("t")), ignorenulls=True).over(w)
    return marks.withColumn("next_dep", nxt).where("kind = 1").select("src", "dst", F.col("t").alias("arr"), "next_dep").distinct()


PARTS_FROM_1 = O.of(O.BOM_COUNTS, "dst FROM it WHERE src = 1")


def _from_part_1(s, d):
    return bounded.closure_from(G.bom(s, d), A.parts_count, s.range(1, 2)).df


query(f"SELECT p_partkey FROM part WHERE p_partkey IN ({PARTS_FROM_1})", "join_semi_reached")(lambda s, d: load(s, d, "part").join(_from_part_1(s, d), F.col("p_partkey") == F.col("dst"), "left_semi").select("p_partkey"))
query(f"SELECT p_partkey FROM part WHERE p_partkey NOT IN ({PARTS_FROM_1})", "join_anti_unreached")(lambda s, d: load(s, d, "part").join(_from_part_1(s, d), F.col("p_partkey") == F.col("dst"), "left_anti").select("p_partkey"))


@query(f"WITH {HALVES} SELECT coalesce(a.src, b.src) AS src, coalesce(a.dst, b.dst) AS dst, coalesce(a.label, -1) AS before, coalesce(b.label, -1) AS after FROM a FULL JOIN b ON a.src = b.src AND a.dst = b.dst WHERE a.label IS DISTINCT FROM b.label")
def join_full_outer_diff(s, d):
    a, b = _halves(s, d)
    j = a.withColumnRenamed("label", "before").join(b.withColumnRenamed("label", "after"), ["src", "dst"], "full")
    return j.where(~F.col("before").eqNullSafe(F.col("after"))).fillna(-1, ["before", "after"])


SHIP_ALL = f"WITH {O.SHIP}"
query(f"{SHIP_ALL} SELECT src, dst, min(cents) AS cheapest, max(cents) AS dearest, count(*) AS n FROM ship GROUP BY ALL", "agg_partial_final")(lambda s, d: G.shipments(s, d).groupBy("src", "dst").agg(F.min(G._cents()).alias("cheapest"), F.max(G._cents()).alias("dearest"), F.count("*").alias("n")))
query(f"WITH {O.LANE} SELECT dst, count(DISTINCT src) AS sources FROM e GROUP BY dst", "agg_distinct")(lambda s, d: G.lane(s, d).groupBy("dst").agg(F.countDistinct("src").alias("sources")))
query(f"WITH {O.LANE} SELECT dst, array_to_string(list_sort(list(DISTINCT src)), ',') AS sources FROM e GROUP BY dst", "agg_collect")(lambda s, d: G.lane(s, d).groupBy("dst").agg(F.array_join(F.transform(F.array_sort(F.collect_set("src")), lambda v: v.cast("string")), ",").alias("sources")))


def _regions(s, d):
    n = load(s, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("src"), F.col("n_regionkey").alias("from_region")), n.select(F.col("n_nationkey").alias("dst"), F.col("n_regionkey").alias("to_region"))
    return _lanes(s, d).join(F.broadcast(a), "src").join(F.broadcast(b), "dst")  # nation has one row per nation


REGIONS = f"FROM ({O.SHORTEST}) it JOIN nation a ON it.src = a.n_nationkey JOIN nation b ON it.dst = b.n_nationkey"
for kind in ("rollup", "cube"):
    query(f"SELECT coalesce(a.n_regionkey, -1) AS from_region, coalesce(b.n_regionkey, -1) AS to_region, min(label) AS label, grouping(a.n_regionkey, b.n_regionkey)::BIGINT AS level {REGIONS} GROUP BY {kind.upper()} (a.n_regionkey, b.n_regionkey)", f"agg_{kind}_region")(
        lambda s, d, kind=kind: getattr(_regions(s, d), kind)("from_region", "to_region").agg(F.min("label").alias("label"), F.grouping_id().alias("level")).fillna(-1, ["from_region", "to_region"])
    )


@query(f"SELECT coalesce(a.n_regionkey, -1) AS from_region, coalesce(b.n_regionkey, -1) AS to_region, max(label) AS label {REGIONS} GROUP BY GROUPING SETS ((a.n_regionkey), (b.n_regionkey))")
def agg_grouping_sets(s, d):
    return s.sql("SELECT from_region, to_region, max(label) AS label FROM {it} GROUP BY GROUPING SETS ((from_region), (to_region))", it=_regions(s, d)).fillna(-1, ["from_region", "to_region"])


TYPES = ("click", "error", "purchase", "signup", "view")
query(f"WITH {O.STEPS} SELECT src, {', '.join(f'max(n) FILTER (dst = {t!r}) AS {t}' for t in TYPES)} FROM e GROUP BY src", "agg_pivot_matrix")(lambda s, d: G.steps(s, d).groupBy("src").pivot("dst", list(TYPES)).agg(F.max("n")))


def _by_label():
    return Window.partitionBy("src").orderBy("label", "dst")


query(O.of(O.SHORTEST, "src, dst, rank() OVER (PARTITION BY src ORDER BY label, dst) AS place FROM it"), "win_rank_targets")(lambda s, d: _lanes(s, d).select("src", "dst", F.rank().over(_by_label()).cast("long").alias("place")))
query(O.of(O.SHORTEST, "src, dst, label FROM it QUALIFY row_number() OVER (PARTITION BY src ORDER BY label, dst) <= 3"), "win_topk_targets")(lambda s, d: _lanes(s, d).withColumn("k", F.row_number().over(_by_label())).where("k <= 3").drop("k"))
query(O.of(O.SHORTEST, "src, dst, ntile(4) OVER (PARTITION BY src ORDER BY label, dst) AS quarter FROM it"), "win_ntile")(lambda s, d: _lanes(s, d).select("src", "dst", F.ntile(4).over(_by_label()).cast("long").alias("quarter")))
query(f"WITH {O.PERT} SELECT src, dst, label FROM e", "win_lead_edges")(lambda s, d: G.pert(s, d).select("src", "dst", "label"))


@query("SELECT o_orderkey, coalesce(date_diff('day', lag(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)::DATE, o_orderdate::DATE), -1) AS gap FROM orders")
def win_lag_gap(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(s, d, "orders").select("o_orderkey", F.coalesce(F.datediff(F.to_date("o_orderdate"), F.to_date(F.lag("o_orderdate").over(w))).cast("long"), F.lit(-1)).alias("gap"))




def _chain():
    return Window.partitionBy("component").orderBy("turn")


query(f"WITH {O.TURN} SELECT conv_id, dst, sum(label) OVER (PARTITION BY conv_id ORDER BY src ROWS UNBOUNDED PRECEDING)::BIGINT AS label FROM e", "win_running_chain")(lambda s, d: G.turns(s, d).select(F.col("component").alias("conv_id"), F.col("next").alias("dst"), F.sum("label").over(_chain().rowsBetween(Window.unboundedPreceding, 0)).alias("label")))
query(f"WITH {O.TURN} SELECT conv_id, src, count(*) OVER (PARTITION BY conv_id ORDER BY src RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS near FROM e", "win_range_frame")(lambda s, d: G.turns(s, d).select(F.col("component").alias("conv_id"), F.col("turn").alias("src"), F.count("*").over(_chain().rangeBetween(-2, 0)).alias("near")))
query(O.of(O.SHORTEST, "src, dst, label FROM it ORDER BY label, src, dst LIMIT 30"), "sort_pairs_limit")(lambda s, d: _lanes(s, d).orderBy("label", "src", "dst").limit(30))
query(O.of(O.SHORTEST, "src, dst, label FROM it WHERE src <> dst ORDER BY label, src, dst LIMIT 10"), "topk_best_pairs")(lambda s, d: _lanes(s, d).where("src <> dst").orderBy("label", "src", "dst").limit(10))
for op, sql in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):
    query(f"WITH {HALVES} SELECT src, dst FROM a {sql} SELECT src, dst FROM b", f"set_{op}")(lambda s, d, op=op: (lambda a, b: {"union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.subtract(b)}[op]())(*[x.select("src", "dst") for x in _halves(s, d)]))


@query(O.RELIABLE)
def fn_math_log_equiv(s, d):
    """Reliability as a shortest path over minus logarithms."""
    e = G.one_label(G.lane30(s, d), "rel").withColumn("label", -F.log("label"))
    return growing.semi_naive(e, A.custom("neg_log", F.min, lambda a, b: a + b, 0.0, A.INF, A.shortest.plus, A.shortest.times, A.shortest.star, idempotent=True, absorptive=True, maximizing=True, largest=False, label_type="double")).df.withColumn("label", F.round(F.exp(-F.col("label")), 9))


query(f"WITH {O.GEO} SELECT substr(src, 1, 1) AS kind, substr(dst, 3)::BIGINT AS key FROM e", "fn_string_vertices")(lambda s, d: G.geo(s, d).select(F.substring("src", 1, 1).alias("kind"), F.split("dst", ":")[1].cast("long").alias("key")))
query(f"WITH {O.flights(30)} SELECT date_trunc('month', dep)::DATE::VARCHAR AS month, sum(arr - dep)::BIGINT AS days FROM e GROUP BY ALL", "fn_date_durations")(lambda s, d: G.flights(s, d).groupBy(F.to_date(F.date_trunc("month", "label.dep")).cast("string").alias("month")).agg(F.sum(F.datediff("label.arr", "label.dep")).alias("days")))
query(O.of(O.SHORTEST, "src, dst, label FROM it"), "fn_map_adjacency")(lambda s, d: _lanes(s, d).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "label"))).alias("m")).select("src", F.explode("m").alias("dst", "label")))
query("SELECT user_id, max((props->>'$.k')::BIGINT) AS k FROM events GROUP BY user_id", "fn_json_props")(lambda s, d: load(s, d, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("user_id").agg(F.max("k").alias("k")))


@query(O.of(O.SIMPLE3, "src, dst, path FROM it WHERE len(path) - len(replace(path, '>', '')) = 3 AND src <> dst"))
def fn_array_paths(s, d):
    e = G.lane30(s, d).select("src", "dst", F.array(F.col("src").cast("long"), F.col("dst").cast("long")).alias("label"))
    df = growing.semi_naive(e, A.simple_paths, False, max_hops=3).df
    return _path(df.where((F.size("label") == 4) & (F.element_at("label", 1) != F.element_at("label", -1)) & F.array_contains("label", F.col("src").cast("long"))))


# --- streams: the same answers as over the table at rest

query("SELECT strftime(time_bucket(INTERVAL 1 day, ts), '%Y-%m-%d %H:%M:%S') AS starts, event_type, count(*) AS n FROM events GROUP BY ALL", "stream_tumbling_steps")(lambda s, d: S.tumbling(s, d))
query("SELECT strftime(t, '%Y-%m-%d %H:%M:%S') AS starts, event_type, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 hour, ts), time_bucket(INTERVAL 12 hour, ts) - INTERVAL 12 hour]) AS t, event_type FROM events) GROUP BY ALL", "stream_sliding_steps")(lambda s, d: S.tumbling(s, d, "24 hours", "12 hours"))
query("""WITH m AS (SELECT user_id, ts, coalesce(ts - lag(ts) OVER w > INTERVAL 2 day, true)::INT AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM m)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS starts, count(*) AS n FROM g GROUP BY user_id, k""", "stream_session_users")(lambda s, d: S.sessions(s, d).withColumn("starts", F.substring("starts", 1, 19)))
query("SELECT event_id, user_id FROM events", "stream_dedup")(lambda s, d: S.deduplicated(s, d))
query("SELECT strftime(time_bucket(INTERVAL 1 day, ts), '%Y-%m-%d %H:%M:%S') AS starts, count(*) AS n, 0::BIGINT AS stragglers FROM events GROUP BY time_bucket(INTERVAL 1 day, ts) HAVING time_bucket(INTERVAL 1 day, ts) + INTERVAL 1 day <= (SELECT max(ts) FROM events) - INTERVAL 2 hour", "stream_watermark_late")(lambda s, d: S.late_events(s, d))
query("SELECT user_id, count(*) AS events, sum(floor(value))::BIGINT AS total FROM events GROUP BY user_id", "stream_stateful_chain")(lambda s, d: S.user_chains(s, d))


@query(O.REACH)
def stream_incremental_closure(s, d):
    path = fresh_path(s, "edge-stream")
    G.handoff(s, d).select("src", "dst", "label").repartition(4).write.parquet(path)
    stream = s.readStream.schema("src long, dst long, label boolean").option("maxFilesPerTrigger", 1).parquet(path)
    return S.incremental_closure(stream, A.reachability).select("src", "dst")


# --- operators of the user's own


@query(COMPOSED)
def udf_scalar_compose(s, d):
    add = pandas_udf(lambda a, b: a + b, "long")
    alg = A.custom("own_sum", F.min, lambda a, b: add(a, b), 0, A.INF, A.shortest.plus, A.shortest.times, idempotent=True, absorptive=True)
    return fold_compose(*_halves(s, d), alg)


@query(COMPOSED)
def udaf_merge(s, d):
    least = pandas_udf(lambda v: int(v.min()), "long", PandasUDFType.GROUPED_AGG)
    a, b = _halves(s, d)
    return products(a, b, A.shortest).groupBy("src", "dst").agg(least("label").alias("label"))


@query(O.CRITICAL)
def udtf_closure(s, d):
    """Closure inside SQL: a table function over each component's edges."""
    import numpy as np

    from pathfold.functions import kernels

    @udtf(returnType="src long, dst long, label long")
    class Close:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["src"], row["dst"], row["label"]))

        def terminate(self):
            for i, j, x in kernels.two_pass_tuples(self.rows, A.critical, star=False):
                yield int(i), int(j), int(np.asarray(x))

    s.udtf.register("pathfold_closure", Close)
    e, _ = cut(G.pert(s, d), "pert")
    e.createOrReplaceTempView("pathfold_edges")
    return s.sql("SELECT src, dst, label FROM pathfold_closure(TABLE(pathfold_edges) PARTITION BY component)")
