"""Methods to compare with: one-path closure, recursive SQL, enumeration without distributivity, and plain closure over components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra, custom, reachability
from pathfold.operators import growing
from pathfold.operators.relation import identity, normalise, products
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import cut, drop_path

ROW_LIMIT = "spark.sql.cteRecursionRowLimit"


def transitive_closure(pairs: DataFrame, reflexive: bool = True) -> DataFrame:
    """Which pairs are connected: attach a constant label, close, keep the ends."""
    return growing.doubling(pairs.select("src", "dst").withColumn("label", F.lit(True)), reachability, reflexive).df.select("src", "dst")


def one_path(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True) -> ClosureResult:
    """Further paths of a known pair are ignored. Right for reachability; for folds that need all paths it is wrong by design."""
    meter = Meter(method="one_path")
    rows, _ = cut(normalise(edges, alg), "edges")
    known, path = cut(identity(rows, alg) if reflexive else rows, "known")
    delta, parts = known, [path]
    while True:
        step = alg.folded(products(delta, rows, alg)).join(known.select("src", "dst"), ["src", "dst"], "left_anti")
        delta, path = cut(step.select(known.columns), "delta")
        meter.rounds += 1
        if delta.isEmpty():
            return ClosureResult(known, meter.done(known.count()))
        parts.append(path)
        known = edges.sparkSession.read.schema(known.schema).parquet(*parts)


def recursive_sql(edges: DataFrame, alg_fold: str, chain: str, max_hops: int = 50) -> DataFrame:
    """Walk enumeration by a recursive query, folded at the end; acyclic or hop-bounded graphs only. `chain` combines r.label and e.label.

    The walks are as many as they are: Spark's own bound on a recursion's rows (a million) is lifted while they are written.
    """
    spark = edges.sparkSession
    edges.createOrReplaceTempView("pathfold_walk_edges")
    walks = spark.sql(f"""
        WITH RECURSIVE walks(src, dst, label, hops) MAX RECURSION LEVEL {max_hops + 1} AS (
          SELECT src, dst, label, 1 FROM pathfold_walk_edges
          UNION ALL
          SELECT r.src, e.dst, {chain}, r.hops + 1 FROM walks r JOIN pathfold_walk_edges e ON r.dst = e.src WHERE r.hops < {max_hops})
        SELECT src, dst, {alg_fold}(label) AS label FROM walks GROUP BY src, dst""")
    kept = spark.conf.get(ROW_LIMIT)
    spark.conf.set(ROW_LIMIT, "-1")
    try:
        return cut(walks, "walks")[0]
    finally:
        spark.conf.set(ROW_LIMIT, kept)


def enumerate_then_fold(edges: DataFrame, along, across) -> DataFrame:
    """For operators without distributivity: list the label of every path, then fold. `along` chains columns, `across` aggregates.

    Acyclic graphs only: growth ends with the longest path, and a walk that comes back to its start is refused.
    """
    spark = edges.sparkSession
    step, path = cut(edges.select("src", "dst", "label"), "walks")
    last = step
    written: dict[str, tuple] = {}  # one scan per type that chaining gives, whatever the number of rounds
    while True:
        rows, back = last.agg(F.count("*"), F.count(F.when(F.col("src") == F.col("dst"), 1))).first()
        if back:
            raise growing.NonAbsorptiveGraphError("a cycle has endlessly many walks; list the paths of acyclic graphs only")
        if not rows:
            break
        written.setdefault(last.schema.json(), (last.schema, []))[1].append(path)
        last, path = cut(last.alias("l").join(step.alias("r"), F.col("l.dst") == F.col("r.src")).select(F.col("l.src"), F.col("r.dst"), along(F.col("l.label"), F.col("r.label")).alias("label")), "walks")
    total = step.limit(0)
    for schema, paths in written.values():
        total = total.unionByName(spark.read.schema(schema).parquet(*paths))
    return total.groupBy("src", "dst").agg(across(F.col("label")).alias("label"))


def strong_components(edges: DataFrame) -> DataFrame:
    """(v, c) for every vertex, c being the smallest member of its strong component; the closure is never built.

    In each turn every vertex takes the smallest vertex that reaches it as its colour; the vertices of a colour that reach the vertex
    it is named after are that vertex's component, and go. Turns end when no vertex is left; each takes at least one component a colour.
    """
    spark = edges.sparkSession
    rows, path = cut(edges.select("src", "dst").where("src is not null and dst is not null").distinct(), "edges")
    left, left_path = cut(rows.select(F.col("src").alias("v")).union(rows.select("dst")).distinct(), "vertices")
    parts, schema = [], None
    while not left.isEmpty():
        colour = growing.semi_naive(rows.withColumn("label", F.lit(True)), _LEAST_ABOVE, start=left.select(F.lit(0).alias("src"), F.col("v").alias("dst"), F.col("v").alias("label")), max_hops=None).df
        colour, colour_path = cut(colour.select(F.col("dst").alias("v"), F.col("label").alias("c")), "colours")
        same = rows.join(colour.withColumnRenamed("v", "src"), "src").join(colour.select(F.col("v").alias("dst"), F.col("c").alias("to")), "dst").where("c = to").select("src", "dst")
        ends = colour.where("v = c").select(F.col("v").alias("src"), F.col("v").alias("dst"), F.lit(True).alias("label"))
        back = growing.semi_naive(same.withColumn("label", F.lit(True)), reachability, start=ends, backward=True).df
        found, part = cut(back.select(F.col("src").alias("v"), F.col("dst").alias("c")), "components")
        parts.append(part)
        schema = found.schema
        gone = found.select("v")
        following, rows_path = cut(rows.join(gone.withColumnRenamed("v", "src"), "src", "left_anti").join(gone.withColumnRenamed("v", "dst"), "dst", "left_anti"), "edges")
        rest, rest_path = cut(left.join(gone, "v", "left_anti"), "vertices")
        for old in (path, left_path, colour_path):
            drop_path(spark, old)
        rows, path, left, left_path = following, rows_path, rest, rest_path
    return spark.read.schema(schema).parquet(*parts) if parts else left.withColumn("c", F.col("v"))


#: Carries the smallest label along edges, whose own label plays no part.
_LEAST_ABOVE = custom("least_above", F.min, lambda a, b: a, None, None, min, lambda a, b: a, idempotent=True, absorptive=True)


def condense_scc(edges: DataFrame) -> DataFrame:
    """Reachability through strong components: (src, dst) of the plain closure, from the closure of the condensed graph alone."""
    rows, _ = cut(edges.select("src", "dst").distinct(), "edges")
    scc, _ = cut(strong_components(rows), "scc")
    top = rows.join(scc.select(F.col("v").alias("src"), F.col("c").alias("cs")), "src").join(scc.select(F.col("v").alias("dst"), F.col("c").alias("cd")), "dst")
    dag, _ = cut(transitive_closure(top.select(F.col("cs").alias("src"), F.col("cd").alias("dst")).where("src <> dst").distinct(), True), "dag")
    dag = dag.unionByName(scc.select(F.col("c").alias("src"), F.col("c").alias("dst"))).distinct()
    return dag.join(scc.select(F.col("c").alias("src"), F.col("v").alias("from")), "src").join(scc.select(F.col("c").alias("dst"), F.col("v").alias("to")), "dst").select(F.col("from").alias("src"), F.col("to").alias("dst"))
