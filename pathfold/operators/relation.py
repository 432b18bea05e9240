"""The relational operators over labelled relations: normal form, folding union, folding composition, identity and powers."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra


def normalise(edges: DataFrame, alg: PathAlgebra) -> DataFrame:
    """One tuple per pair (or pair and element), null endpoints and zero labels dropped; both endpoints must be of one type."""
    kinds = dict((f.name, f.dataType) for f in edges.schema)
    if kinds["src"] != kinds["dst"]:
        raise TypeError(f"endpoints of different types: {kinds['src'].simpleString()} and {kinds['dst'].simpleString()}")
    rows = edges.where("src is not null and dst is not null").na.drop(subset=[c for c in alg.labels if c in edges.columns], how="all")
    rows = alg.folded(rows.select("src", "dst", *alg.labels))
    if alg.fold is None or alg.parts or alg.zero is None or isinstance(alg.zero, (tuple, frozenset)):
        return rows
    return rows.where(F.col("label") != F.lit(alg.zero))


class LabelDomainError(ValueError):
    """A label for which the algebra's declared properties do not hold, such as a negative cost."""


def check_domain(rows: DataFrame, alg: PathAlgebra) -> None:
    for name, part in alg.parts or (("label", alg),):
        if part.domain is not None and not rows.where(~part.domain(F.col(name))).isEmpty():
            raise LabelDomainError(f"a label of {name} lies outside the domain of {part.name}")


def fold_union(r: DataFrame, s: DataFrame, alg: PathAlgebra) -> DataFrame:
    """Pairs of either side; the label folds all tuples of both. Partial sums run before the shuffle."""
    return alg.folded(r.select("src", "dst", *alg.labels).unionByName(s.select("src", "dst", *alg.labels)))


def products(r: DataFrame, s: DataFrame, alg: PathAlgebra, hint: str | None = None) -> DataFrame:
    """All chains of a left and a right tuple that meet, before folding."""
    on = F.col("l.dst") == F.col("r.src")
    if alg.condition is not None:
        on = on & alg.condition(F.col("l.label"), F.col("r.label"))
    right = s.alias("r")
    return r.alias("l").join(right.hint(hint) if hint else right, on).select(F.col("l.src").alias("src"), F.col("r.dst").alias("dst"), *alg.chained("l", "r"))


def fold_compose(r: DataFrame, s: DataFrame, alg: PathAlgebra, hint: str | None = None) -> DataFrame:
    """For every pair, the fold over all middle vertices of the chained labels."""
    return alg.folded(products(r, s, alg, hint))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("v")).union(edges.select(F.col("dst").alias("v"))).where("v is not null").distinct()


def identity(edges: DataFrame, alg: PathAlgebra) -> DataFrame:
    """One unit-labelled self tuple per vertex."""
    if alg.name.startswith("witness"):
        return vertices(edges).select(F.col("v").alias("src"), F.col("v").alias("dst"), F.struct(F.lit(0 if "shortest" in alg.name or "hop" in alg.name else 1.0).alias("value"), F.lit(0).alias("hops"), F.array("v").alias("path")).alias("label"))
    if alg.unit is None:
        raise ValueError(f"{alg.name} has no unit; ask for the closure without identity")
    return vertices(edges).select(F.col("v").alias("src"), F.col("v").alias("dst"), *alg.unit_columns())


def power(edges: DataFrame, alg: PathAlgebra, exponent: int) -> DataFrame:
    """The exact power of a relation, by squaring."""
    if exponent == 0:
        return identity(edges, alg)
    half = power(edges, alg, exponent // 2) if exponent > 1 else None
    if half is None:
        return edges
    square = fold_compose(half, half, alg)
    return fold_compose(square, edges, alg) if exponent % 2 else square


def row(r: DataFrame, vertex) -> DataFrame:
    return r.where(F.col("src") == F.lit(vertex))


def column(r: DataFrame, vertex) -> DataFrame:
    return r.where(F.col("dst") == F.lit(vertex))


def reversed_edges(edges: DataFrame) -> DataFrame:
    return edges.select(*[F.col({"src": "dst", "dst": "src"}.get(c, c)).alias(c) for c in edges.columns])
