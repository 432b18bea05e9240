"""Widest paths of symmetric relations by thresholds: from the widest edge down, each threshold settles all pairs of the parts it joins.

The parts are kept as lists and joined end to end, with the joining label between them; so a pair's label is the least of those that stand
between its two vertices, and the whole closure is written from one list of the vertices without a product of pairs. Partitions first
reduce their edges to a spanning forest; one list of at most `MOST` vertices is shared by all tasks.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra, widest
from pathfold.operators.relation import vertices
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import ship

MOST, ROWS, SPAN = 2_000_000, 1 << 17, 64


def _root(above: list, v: int) -> int:
    while above[v] != v:
        above[v] = above[above[v]]
        v = above[v]
    return v


def forest(src: np.ndarray, dst: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Positions of the edges of a spanning forest of the widest edges, widest first."""
    names, codes = np.unique(np.concatenate([src, dst]), return_inverse=True)
    i, j = codes[: len(src)].tolist(), codes[len(src) :].tolist()
    above, taken = list(range(len(names))), []
    for k in np.argsort(-label, kind="stable").tolist():
        a, b = _root(above, i[k]), _root(above, j[k])
        if a != b:
            above[a] = b
            taken.append(k)
    return np.array(taken, np.int64)


def listed(i: np.ndarray, j: np.ndarray, label: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Vertices 0 to n - 1 in order, and after each the label that joins it to the next; 0 between parts that nothing joins."""
    above, head, tail = list(range(n)), list(range(n)), list(range(n))
    following, gap = [-1] * n, [0] * n
    for a, b, x in zip(i.tolist(), j.tolist(), label.tolist(), strict=True):
        a, b = _root(above, a), _root(above, b)
        if a != b:
            following[tail[a]], gap[tail[a]] = head[b], x
            tail[a], above[b] = tail[b], a
    order = []
    for v in range(n):
        if above[v] == v:
            v = head[v]
            while v >= 0:
                order.append(v)
                v = following[v]
    order = np.array(order, np.int64)
    return order, np.array(gap, np.int64)[order] if n else np.zeros(0, np.int64)


def fits(rows: DataFrame, alg: PathAlgebra) -> bool:
    """Whether the relation is symmetric, its labels are bigints above 0 and the algebra takes the widest of the narrowest."""
    kinds = dict(rows.dtypes)
    if alg is not widest or kinds["label"] != "bigint" or kinds["src"] not in ("bigint", "int"):
        return False
    back = rows.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "label")
    return rows.where("label <= 0").isEmpty() and rows.join(back, ["src", "dst", "label"], "left_anti").isEmpty() and vertices(rows).count() <= MOST


def closed(rows: DataFrame, reflexive: bool, loops: bool, method: str) -> ClosureResult:
    """The closure of normalised rows; `loops`: without identity, also the widest way from each vertex back to itself."""
    spark = rows.sparkSession
    ship(spark)
    meter = Meter(method=method)

    def reduce(frames):
        kept = None
        for frame in frames:
            kept = frame if kept is None else pd.concat([kept, frame], ignore_index=True)
            kept = kept.iloc[forest(kept["src"].to_numpy(), kept["dst"].to_numpy(), kept["label"].to_numpy())].reset_index(drop=True)
        if kept is not None:
            yield kept

    kinds = dict(rows.dtypes)
    part = rows.where("src < dst").select("src", "dst", "label").mapInPandas(reduce, f"src {kinds['src']}, dst {kinds['dst']}, label bigint").toArrow()
    src, dst, label = (part.column(c).to_numpy().astype(np.int64) for c in ("src", "dst", "label"))
    own = rows.where("src = dst").select("src", "label").toArrow()
    taken = forest(src, dst, label)
    names = np.unique(np.concatenate([src, dst, own.column("src").to_numpy().astype(np.int64)]))
    order, gap = listed(np.searchsorted(names, src[taken]), np.searchsorted(names, dst[taken]), label[taken], len(names))
    ids, n = names[order], len(names)
    self_label = np.maximum(gap, np.concatenate([[0], gap[:-1]])) if n else gap
    place = np.argsort(ids)
    np.maximum.at(self_label, place[np.searchsorted(ids[place], own.column("src").to_numpy())], own.column("label").to_numpy())
    ends = np.flatnonzero(gap == 0)
    last = ends[np.searchsorted(ends, np.arange(n))] if n else ends
    shared = spark.sparkContext.broadcast((ids, gap, last, self_label))
    kind = pa.int64() if kinds["src"] == "bigint" else pa.int32()
    unit = widest.unit

    def run(batches):
        ids, gap, last, self_label = shared.value

        def batch(i, j, x):
            return pa.RecordBatch.from_arrays([pa.array(i).cast(kind), pa.array(j).cast(kind), pa.array(x)], names=["src", "dst", "label"])

        for numbers in batches:
            for first in numbers.column(0).to_numpy():
                held: list = []
                size = 0
                for p in range(int(first) * SPAN, min((int(first) + 1) * SPAN, len(ids))):
                    if reflexive or (loops and self_label[p]):
                        held.append((ids[p : p + 1], ids[p : p + 1], np.array([unit], np.int64) if reflexive else self_label[p : p + 1]))
                        size += 1
                    if last[p] > p:
                        x = np.minimum.accumulate(gap[p : last[p]])
                        here, there = np.full(len(x), ids[p]), ids[p + 1 : last[p] + 1]
                        held += [(here, there, x), (there, here, x)]
                        size += 2 * len(x)
                    if size >= ROWS:
                        yield batch(*map(np.concatenate, zip(*held, strict=True)))
                        held, size = [], 0
                if held:
                    yield batch(*map(np.concatenate, zip(*held, strict=True)))

    numbers = spark.range(-(-n // SPAN)).repartition(max(1, min(-(-n // SPAN), 8 * spark.sparkContext.defaultParallelism)))
    df = numbers.mapInArrow(run, rows.select("src", "dst", "label").schema)
    sizes = np.diff(np.concatenate([[-1], ends])).astype(np.int64)
    meter.rounds, meter.settled = len(np.unique(label[taken])), len(taken)
    pairs = int((sizes * (sizes - 1)).sum()) + (n if reflexive else int((self_label > 0).sum()) if loops else 0)
    return ClosureResult(df, meter.done(pairs))
