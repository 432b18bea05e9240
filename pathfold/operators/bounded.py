"""Closures with given endpoints: only the rows that are asked for are ever built, for every algebra and in either direction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra, reachability
from pathfold.operators import growing
from pathfold.operators.relation import identity, normalise
from pathfold.plans.meter import ClosureResult
from pathfold.runtime import cut


def _ends(frame: DataFrame, name: str) -> DataFrame:
    return frame.select(F.col(frame.columns[0]).alias(name)).where(f"{name} is not null").distinct()


def _only(df: DataFrame, sources: DataFrame | None, sinks: DataFrame | None) -> DataFrame:
    columns = df.columns
    for frame, name in ((sources, "src"), (sinks, "dst")):
        if frame is not None:
            df = df.join(_ends(frame, name), name, "left_semi")
    return df.select(*columns)


def has_unit(alg: PathAlgebra) -> bool:
    return alg.unit is not None or alg.name.startswith("witness")


def reachable_part(edges: DataFrame, sources: DataFrame | None, sinks: DataFrame | None) -> DataFrame:
    """The edges on walks from the sources, and to the sinks where those are given."""
    columns = edges.columns
    for frame, near, far, backward in ((sources, "src", "dst", False), (sinks, "dst", "src", True)):
        if frame is not None:
            plain = edges.select("src", "dst").distinct().withColumn("label", F.lit(True))
            ends = _ends(frame, "v")
            start = ends.select(F.col("v").alias("src"), F.col("v").alias("dst"), F.lit(True).alias("label"))
            found = growing.semi_naive(plain, reachability, start=start, backward=backward).df.select(F.col(far).alias("v")).unionByName(ends).distinct()
            edges = edges.join(found.withColumnRenamed("v", near), near, "left_semi").select(*columns)
    return edges


def closure_from(edges: DataFrame, alg: PathAlgebra, sources: DataFrame | None = None, sinks: DataFrame | None = None, max_hops: int | None = None, reflexive: bool = True) -> ClosureResult:
    """Pairs from the sources to the sinks (frames of one column; either may be left out). With sinks alone paths grow at their beginning.

    Seeds are the empty paths of the given ends, or their edges where the algebra has no unit or the empty path is not wanted.
    Raises NonAbsorptiveGraphError where a cycle in reach adds to a label; the planner then eliminates on the part in reach.
    """
    if sources is None and sinks is None:
        raise ValueError("neither sources nor sinks")
    rows, _ = cut(normalise(edges, alg), "edges")
    backward = sources is None
    reflexive = reflexive and has_unit(alg)
    seeds = identity(rows, alg) if reflexive else rows
    start = _only(seeds, sources, None) if not backward else _only(seeds, None, sinks)
    start = start.select("src", "dst", *alg.labels)
    if max_hops is not None and max_hops < 1 and not reflexive:
        start = start.where("false")
    if alg.idempotent:
        out = growing.semi_naive(rows, alg, start=start, max_hops=max_hops, backward=backward, start_hops=0 if reflexive else 1)
    else:
        out = _counting(rows, alg, start, max_hops, backward, 0 if reflexive else 1)
    df = out.df if backward or sinks is None else _only(out.df, None, sinks).select("src", "dst", *alg.labels)
    return ClosureResult(df, out.meter)


def _counting(rows: DataFrame, alg: PathAlgebra, start: DataFrame, max_hops: int | None, backward: bool, lengths: int) -> ClosureResult:
    """Exact lengths for folds that count: each path once."""
    run = growing._Run(rows, alg, "bounded_frontier", True, max_hops)
    last = known = run.keep(start)
    while run.more(lengths):
        last = run.keep(run.compose(run.edges, last) if backward else run.compose(last, run.edges))
        lengths += 1
        run.meter.rounds += 1
        run.meter.settle(last.count())
        run.guard(last, False)
        if last.isEmpty():
            break
        run.endless(lengths)
        known = known.unionByName(last)
    return run.result(alg.folded(known))


def set_to_set(edges: DataFrame, alg: PathAlgebra, sources: DataFrame, sinks: DataFrame) -> DataFrame:
    """One label: the fold over all paths from any source to any sink."""
    return closure_from(edges, alg, sources, sinks).df.agg(*[a.fold(F.col(c)).alias(c) for c, a in (alg.parts or (("label", alg),))])


def pairs(edges: DataFrame, alg: PathAlgebra, wanted: DataFrame) -> DataFrame:
    """Only the listed pairs (src, dst)."""
    found = closure_from(edges, alg, wanted.select("src")).df
    return found.join(wanted.select("src", "dst").distinct(), ["src", "dst"], "left_semi")
