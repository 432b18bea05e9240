"""Connected components of an edge table by alternating large and small stars, each round cut to the shared folder."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.llm.common import cut, drop_path

ONE_TASK = 1_000_000


def _large(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.least("m", "a").alias("b"))


def _small(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).where("a <> b")


def _in_one_task(batches):
    """Union of all edges of one bounded table."""
    parts = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches]
    a, b = (np.concatenate([np.zeros(0, np.int64), *[p[k] for p in parts]]) for k in (0, 1))
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    root = np.arange(len(nodes))
    join_roots(root, at[: len(a)], at[len(a) :])
    yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(nodes[root] if len(nodes) else nodes)], names=["node", "comp"])


def join_roots(root: np.ndarray, i: np.ndarray, j: np.ndarray) -> None:
    """Union of all pairs, in place; every root is the smallest of its set."""
    while len(i):
        a, b = root[i], root[j]
        differ = a != b
        if not differ.any():
            return
        i, j, a, b = i[differ], j[differ], a[differ], b[differ]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while (root[root] != root).any():
            root[:] = root[root]


def components(edges: DataFrame, most_rounds: int = 100, one_task: int = ONE_TASK) -> tuple[DataFrame, str]:
    """(node, comp) for every node with an edge, comp being the smallest node of its component; and the scratch path.

    Self edges and repeats are harmless; no edges give no rows. A table of at most `one_task` distinct edges (16 MB) is joined in one
    executor task; larger ones take rounds that grow with the logarithm of the longest chain. Both give the same result. Raises if the rounds do not settle.
    """
    spark = edges.sparkSession
    now, path = cut(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    if now.count() <= one_task:
        found, new = cut(now.coalesce(1).mapInArrow(_in_one_task, "node long, comp long"), "components")
        drop_path(spark, path)
        return found, new
    before = None
    for _ in range(most_rounds):
        state = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(state) == before or not state[0]:
            break
        before = tuple(state)
        following, new = cut(_small(_large(now).distinct()).distinct(), "edges")
        drop_path(spark, path)
        now, path = following, new
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    roots = now.select(F.col("b").alias("node")).distinct().withColumn("comp", F.col("node"))
    return now.select(F.col("a").alias("node"), F.col("b").alias("comp")).unionByName(roots), path
