"""Label algebras: how labels chain along a path and fold across paths, as Spark expressions and as Python/numpy functions.

A relation has the columns src, dst and label (or several label columns for a product). A missing tuple is the algebra's zero, so
zero is never stored. Set-valued labels are kept in first normal form: one row per element, folding is distinct, and chaining is a
join with a condition.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from typing import Any

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

INF = float("inf")


@dataclass(frozen=True)
class PathAlgebra:
    name: str
    fold: Callable[[Column], Column] | None  # an aggregate; None: distinct rows
    chain: Callable[[Column, Column], Column]
    unit: Any  # None: the algebra has no unit
    zero: Any
    plus: Callable[[Any, Any], Any]  # of Python values and numpy arrays
    times: Callable[[Any, Any], Any]
    star: Callable[[Any], Any] | None
    idempotent: bool = True
    absorptive: bool = True
    maximizing: bool = True
    stabilising: bool = False
    largest: bool | None = None  # maximizing: whether the numerically larger label is the better one
    absorbs: Callable[[Column], Column] | None = None  # whether a cycle with this label adds nothing; for algebras that are not absorptive
    condition: Callable[[Column, Column], Column] | None = None  # extra join condition of a chain
    element: Callable[[Any, Any], Any] | None = None  # set-valued: chain of two elements, None where they do not chain
    meets: Callable[[Any, Any], Any] | None = None  # sets of (departure, arrival): whether an arrival and a departure chain, of arrays of days
    unit_labels: Callable[[DataFrame], DataFrame] | None = None  # set-valued: rows of the identity from the vertices and all edges
    label_type: str = "bigint"
    dtype: Any = np.float64
    distributive: bool = True
    domain: Callable[[Column], Column] | None = None  # labels for which the declared properties hold
    parts: tuple[tuple[str, PathAlgebra], ...] = field(default=())

    @property
    def labels(self) -> list[str]:
        return [c for c, _ in self.parts] or ["label"]

    @property
    def growable(self) -> bool:
        return self.absorptive or self.stabilising

    def folded(self, df: DataFrame) -> DataFrame:
        """One tuple per pair, or per pair and element."""
        if self.fold is None:
            return df.select("src", "dst", "label").distinct()
        if self.parts:
            return df.groupBy("src", "dst").agg(*[a.fold(F.col(c)).alias(c) for c, a in self.parts])
        return df.groupBy("src", "dst").agg(self.fold(F.col("label")).alias("label"))

    def chained(self, left: str, right: str) -> list[Column]:
        if self.parts:
            return [a.chain(F.col(f"{left}.{c}"), F.col(f"{right}.{c}")).alias(c) for c, a in self.parts]
        return [self.chain(F.col(f"{left}.label"), F.col(f"{right}.label")).alias("label")]

    def unit_columns(self) -> list[Column]:
        if self.parts:
            return [F.lit(a.unit).cast(a.label_type).alias(c) for c, a in self.parts]
        return [F.lit(self.unit).cast(self.label_type).alias("label")]

    def better(self, new: Column, old: Column) -> Column:
        return new > old if self.largest else new < old


def _or(a, b):
    return np.logical_or(a, b)


def _and(a, b):
    return np.logical_and(a, b)


def _mul(a, b):
    """Product with 0 * inf = 0, as absent tuples demand."""
    with np.errstate(invalid="ignore"):
        out = np.multiply(a, b)
    return np.where((np.asarray(a) == 0) | (np.asarray(b) == 0), 0.0, out)


def _constant(value):
    return lambda x: np.full_like(np.asarray(x), value)


reachability = PathAlgebra("reachability", F.bool_or, lambda a, b: a & b, True, False, _or, _and, _constant(True), largest=True, label_type="boolean", dtype=np.bool_)
WIDEST_UNIT = (1 << 63) - 1  # the largest bigint stands for no limit
widest = PathAlgebra("widest", F.max, F.least, WIDEST_UNIT, 0, np.maximum, np.minimum, lambda x: np.full(np.shape(x), float(WIDEST_UNIT)), largest=True)
critical = PathAlgebra(
    "critical", F.max, lambda a, b: a + b, 0, -INF, np.maximum, np.add, lambda x: np.where(np.asarray(x) <= 0, 0.0, INF), absorptive=False, maximizing=False, absorbs=lambda c: c <= 0
)
reliable = PathAlgebra("reliable", F.max, lambda a, b: a * b, 1.0, 0.0, np.maximum, np.multiply, _constant(1.0), largest=True, label_type="double", domain=lambda c: c.between(0, 1))
shortest = PathAlgebra("shortest", F.min, lambda a, b: a + b, 0, INF, np.minimum, np.add, _constant(0.0), largest=False, domain=lambda c: c >= 0)
hop_count = replace(shortest, name="hop_count")
parts_count = PathAlgebra(
    "parts_count", F.sum, lambda a, b: a * b, 1, 0, np.add, _mul, lambda x: np.where(np.asarray(x) == 0, 1.0, INF),
    idempotent=False, absorptive=False, maximizing=False, absorbs=lambda c: c == 0,
)


def _geometric(x):
    x = np.asarray(x, np.float64)
    with np.errstate(divide="ignore"):
        return np.where(x < 1, 1 / (1 - np.minimum(x, 1)), INF)


visits = replace(parts_count, name="visits", star=_geometric, unit=1.0, zero=0.0, label_type="double")


def _set_times(element):
    return lambda a, b: frozenset(z for x in a for y in b if (z := element(x, y)) is not None)


def _set_star(times, unit):
    """Unit, element and all its products until nothing is added."""

    def star(x):
        total, last = frozenset(unit) | x, x
        while last:
            last = times(last, x) - total
            total |= last
        return total

    return star


def _closure(times):
    return lambda x: _set_star(times, ())(x)


def _pair_chain(a: Column, b: Column) -> Column:
    return F.struct(a["dep"].alias("dep"), b["arr"].alias("arr"))


def connections(wait: str) -> PathAlgebra:
    """Sets of (departure, arrival): exact needs arrival = next departure, stopover arrival < next departure and has no unit."""
    if wait == "exact":
        element = lambda x, y: (x[0], y[1]) if x[1] == y[0] else None
        condition = lambda a, b: a["arr"] == b["dep"]
        meets = np.equal
    else:
        element = lambda x, y: (x[0], y[1]) if x[1] < y[0] else None
        condition = lambda a, b: a["arr"] < b["dep"]
        meets = np.less
    times = _set_times(element)
    return PathAlgebra(
        f"{wait}_connections", None, _pair_chain, None, frozenset(), lambda a, b: a | b, times, _closure(times), absorptive=False, maximizing=False, stabilising=True,
        condition=condition, element=element, meets=meets, label_type="struct<dep:date,arr:date>", dtype=object,
    )


def stopover_between(least_days: int, most_days: int) -> PathAlgebra:
    """Stop-over connections whose every wait lies between two bounds; the waits are between legs, so chaining stays associative."""
    base = connections("stopover")
    element = lambda x, y: (x[0], y[1]) if least_days <= (y[0] - x[1]).days <= most_days else None
    times = _set_times(element)
    return replace(
        base, name=f"stopover_{least_days}_{most_days}", condition=lambda a, b: F.datediff(b["dep"], a["arr"]).between(least_days, most_days), element=element, times=times, star=_closure(times),
        meets=lambda arr, dep: (least_days <= dep - arr) & (dep - arr <= most_days),
    )


exact_connections, stopover_connections = connections("exact"), connections("stopover")


def _path_element(x: tuple, y: tuple):
    joined = x + y[1:] if x and y else x or y
    inner = joined[1:] if joined and joined[0] == joined[-1] and len(joined) > 1 else joined
    return joined if len(set(inner)) == len(inner) else None


def _simple(path: Column) -> Column:
    body = F.when(F.element_at(path, 1) == F.element_at(path, -1), F.slice(path, 2, F.size(path) - 1)).otherwise(path)
    return F.size(F.array_distinct(body)) == F.size(body)


def _join_paths(a: Column, b: Column) -> Column:
    return F.concat(a, F.slice(b, 2, F.greatest(F.size(b) - 1, F.lit(0))))


_path_times = _set_times(_path_element)
simple_paths = PathAlgebra(
    "simple_paths", None, _join_paths, None, frozenset(), lambda a, b: a | b, _path_times, lambda x: frozenset({()}) | x, absorptive=False, maximizing=False, stabilising=True,
    condition=lambda a, b: _simple(_join_paths(a, b)), element=_path_element, label_type="array<bigint>", dtype=object,
)


def product(**parts: PathAlgebra) -> PathAlgebra:
    """Several label columns, each with its own pair of operators, closed together."""
    items = tuple(parts.items())
    return PathAlgebra(
        "product(" + ", ".join(f"{c}: {a.name}" for c, a in items) + ")", F.max, lambda a, b: a, tuple(a.unit for _, a in items), tuple(a.zero for _, a in items),
        lambda x, y: tuple(a.plus(p, q) for (_, a), p, q in zip(items, x, y, strict=True)), lambda x, y: tuple(a.times(p, q) for (_, a), p, q in zip(items, x, y, strict=True)),
        lambda x: tuple(a.star(p) for (_, a), p in zip(items, x, strict=True)),
        idempotent=all(a.idempotent for _, a in items), absorptive=all(a.absorptive for _, a in items), maximizing=False, parts=items, dtype=object,
    )


def with_witness(base: PathAlgebra) -> PathAlgebra:
    """Also one best path: labels are structs (value, hops, path), compared in that order. For shortest and reliable."""
    if not base.maximizing or base.name not in ("shortest", "reliable", "hop_count"):
        raise ValueError("a witness needs an algebra whose extensions are strictly monotone")
    sign = -1 if base.largest else 1
    key = lambda x: (sign * x[0], x[1], x[2])
    chain = lambda a, b: F.struct(base.chain(a["value"] * sign, b["value"] * sign).__mul__(sign).alias("value"), (a["hops"] + b["hops"]).alias("hops"), _join_paths(a["path"], b["path"]).alias("path"))
    return PathAlgebra(
        f"witness({base.name})", F.min, chain, None, None, lambda x, y: y if x is None else x if y is None else min(x, y, key=key), lambda x, y: (base.times(x[0], y[0]), x[1] + y[1], x[2] + y[2][1:]),
        lambda x: None, maximizing=False, label_type="struct", dtype=object,
    )


def custom(name: str, fold, chain, unit, zero, plus, times, star=None, **flags) -> PathAlgebra:
    """Operators of the user's own; declare only the properties that hold. With `samples`, labels of the kind to come, the laws and the
    declared properties are tried on them, and an algebra that breaks one is refused."""
    samples = flags.pop("samples", None)
    alg = PathAlgebra(name, fold, chain, unit, zero, plus, times, star, **({"idempotent": False, "absorptive": False, "maximizing": False} | flags))
    if samples is not None:
        from pathfold.functions import properties

        broken = list(properties.check_laws(alg, samples).broken)
        broken += [p for p, holds in (("idempotent", properties.is_idempotent), ("absorptive", properties.is_absorptive_algebra), ("maximizing", properties.is_maximizing)) if getattr(alg, p) and not holds(alg, samples)]
        if broken:
            raise ValueError(f"{name} breaks: {', '.join(broken)}")
    return alg


ALGEBRAS = {a.name: a for a in (reachability, widest, critical, reliable, shortest, hop_count, parts_count, visits, exact_connections, stopover_connections, simple_paths)}
