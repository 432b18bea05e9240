"""Which laws an algebra obeys, and which properties a graph has."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product as combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra
from pathfold.runtime import cut, drop_path


@dataclass(frozen=True)
class LawReport:
    broken: tuple[str, ...]

    @property
    def holds(self) -> bool:
        return not self.broken


def _same(a, b) -> bool:
    if isinstance(a, (frozenset, tuple)) or a is None or b is None:
        return a == b
    return bool(np.isclose(float(a), float(b), rtol=1e-9)) if np.isfinite(float(a)) and np.isfinite(float(b)) else float(a) == float(b)


def check_laws(alg: PathAlgebra, samples: list) -> LawReport:
    """Closed-semiring laws over all triples of sample labels."""
    p, t, broken = alg.plus, alg.times, set()
    values = [*samples, alg.zero, *([alg.unit] if alg.unit is not None else [])]
    for x, y, z in combinations(values, repeat=3):
        if not _same(p(x, y), p(y, x)):
            broken.add("fold is commutative")
        if not _same(p(p(x, y), z), p(x, p(y, z))):
            broken.add("fold is associative")
        if not _same(t(t(x, y), z), t(x, t(y, z))):
            broken.add("chain is associative")
        if not (_same(t(x, p(y, z)), p(t(x, y), t(x, z))) and _same(t(p(x, y), z), p(t(x, z), t(y, z)))):
            broken.add("chain distributes over fold")
    for x in values:
        if not _same(p(x, alg.zero), x):
            broken.add("zero is neutral for fold")
        if alg.unit is not None and not (_same(t(x, alg.unit), x) and _same(t(alg.unit, x), x)):
            broken.add("unit is neutral for chain")
        if alg.unit is not None and alg.star is not None and not _same(alg.star(x), p(alg.unit, t(x, alg.star(x)))):
            broken.add("star equation")
    return LawReport(tuple(sorted(broken)))


def is_idempotent(alg: PathAlgebra, samples: list) -> bool:
    return all(_same(alg.plus(x, x), x) for x in samples)


def is_absorptive_algebra(alg: PathAlgebra, samples: list) -> bool:
    return alg.unit is not None and all(_same(alg.plus(x, alg.unit), alg.unit) for x in samples)


def is_maximizing(alg: PathAlgebra, samples: list) -> bool:
    """Fold picks one of the two, and chaining never improves on either side."""
    picks = all(any(_same(alg.plus(x, y), v) for v in (x, y)) for x, y in combinations(samples, repeat=2))
    return picks and all(_same(alg.plus(x, alg.times(x, y)), x) and _same(alg.plus(y, alg.times(x, y)), y) for x, y in combinations(samples, repeat=2))


def levels(edges: DataFrame, most_rounds: int = 10_000) -> tuple[DataFrame, bool, int]:
    """Vertices peeled by rounds of those without an incoming edge from an unpeeled one: (vertex, level), whether all went, rounds."""
    left, path = cut(edges.select("src", "dst").distinct(), "peel")
    vertices = left.select(F.col("src").alias("v")).union(left.select("dst")).distinct()
    done, round_ = None, 0
    remaining, rpath = cut(vertices, "peel")
    while round_ < most_rounds:
        if remaining.isEmpty():
            return done if done is not None else vertices.withColumn("level", F.lit(0)), True, round_
        free = remaining.join(left.select(F.col("dst").alias("v")).distinct(), "v", "left_anti")
        peeled, _ = cut(free.withColumn("level", F.lit(round_)), "peel")
        if peeled.isEmpty():
            return done if done is not None else peeled, False, round_
        done = peeled if done is None else done.unionByName(peeled)
        following, new = cut(left.join(peeled.select(F.col("v").alias("src")), "src", "left_anti"), "peel")
        rest, rnew = cut(remaining.join(peeled, "v", "left_anti"), "peel")
        drop_path(edges.sparkSession, path)
        drop_path(edges.sparkSession, rpath)
        left, path, remaining, rpath, round_ = following, new, rest, rnew, round_ + 1
    raise RuntimeError("too many levels")


def is_acyclic(edges: DataFrame) -> bool:
    return levels(edges)[1]


def is_absorptive_graph(edges: DataFrame, alg: PathAlgebra) -> bool:
    """Every graph for an absorptive algebra, every acyclic graph for any; otherwise growing itself guards against cycles that add."""
    if alg.absorptive:
        return True
    return is_acyclic(edges)
