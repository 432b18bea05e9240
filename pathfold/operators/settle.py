"""Path-losing closure for maximizing algebras: final pairs first, in best order, alone or in batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra
from pathfold.operators import bottleneck
from pathfold.operators.direct import by_component
from pathfold.operators.growing import NotFinishedError
from pathfold.operators.relation import check_domain, fold_union, identity, normalise, products
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import cut, drop_path


class NotMaximizingError(ValueError):
    """Best-first order is only right where extending a path never improves it."""


def _require(alg: PathAlgebra) -> None:
    if not alg.maximizing or alg.largest is None:
        raise NotMaximizingError(alg.name)


def all_pairs(edges: DataFrame, alg: PathAlgebra, component: str | None = None, reflexive: bool = True) -> ClosureResult:
    """One pair at a time from a heap, each component in a task of its own. Without identity: the pairs of different vertices."""
    _require(alg)
    check_domain(edges, alg)
    return by_component(edges, alg, "settle", component, reflexive=reflexive)


def from_sources(edges: DataFrame, alg: PathAlgebra, sources: list) -> ClosureResult:
    """Best-first from the given sources only, growing to the right by edges."""
    _require(alg)
    check_domain(edges, alg)
    return by_component(edges, alg, "settle", sources=set(sources))


def batched(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True, most_rounds: int | None = None) -> ClosureResult:
    """Across the cluster: in each round all tentative pairs settle that nothing later can beat. Final pairs are only ever added to.

    Later products chain the best tentative pair with at least one more edge, so they are no better than it chained with the
    best edge; all pairs at least that good are final. Widest paths of a symmetric relation settle by thresholds, a batch each. Raises where `most_rounds` do not suffice.
    """
    _require(alg)
    meter, spark = Meter(method="settle_batched"), edges.sparkSession
    rows, _ = cut(normalise(edges, alg), "edges")
    check_domain(rows, alg)
    if most_rounds is None and bottleneck.fits(rows, alg):
        return bottleneck.closed(rows, reflexive, False, "settle_batched")
    best_of = F.max if alg.largest else F.min
    at_least = (lambda a, b: a >= b) if alg.largest else (lambda a, b: a <= b)
    edge = rows.where("src <> dst").agg(best_of("label").alias("edge")).first()[0]
    waiting, path = cut(fold_union(identity(rows, alg), rows.where("src <> dst"), alg), "waiting")
    final, parts = waiting.where("false"), []
    while True:
        top = waiting.agg(best_of("label").alias("top")).first()[0]
        if top is None:
            break
        if most_rounds is not None and meter.rounds >= most_rounds:
            raise NotFinishedError(f"settle_batched: pairs are left after {most_rounds} rounds")
        mark = top if edge is None else spark.range(1).select(alg.chain(F.lit(top), F.lit(edge)).alias("m")).first()["m"]
        settled, part = cut(waiting.where((F.col("label") == F.lit(top)) | at_least(F.col("label"), F.lit(mark))), "settled")
        parts.append(part)
        final = spark.read.schema(settled.schema).parquet(*parts)
        left = products(final, settled, alg)
        right = products(settled, final, alg)
        made = meter.watch(left.unionByName(right)).join(final.select("src", "dst"), ["src", "dst"], "left_anti")
        rest = waiting.join(settled.select("src", "dst"), ["src", "dst"], "left_anti")
        waiting, following = cut(fold_union(rest, made, alg), "waiting")
        drop_path(spark, path)
        path = following
        meter.rounds += 1
        meter.settle(0)
    out = final if reflexive else final.where("src <> dst")
    return ClosureResult(out, meter.done(out.count()))
