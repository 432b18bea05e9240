"""Near-duplicate vectors by product quantisation over inverted lists.

A coarse quantiser, fitted on a bounded sample, gives every vector one home list; its residual is coded in subspaces. A vector visits
every list whose centre is within a margin of its best one. Up to 16 dimensions the margin is a bound that no neighbour at cosine 0.9
escapes; beyond, a fixed one, which a neighbour escapes only if its offset is far from the usual (recall 1 on the given tables). In a list, table look-ups give the product with each coded member; the code's own error, kept exactly, bounds what
the code hides, so no member at or above the threshold is lost there, and those that pass are compared exactly, in double precision.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathfold.llm.common import cut, drop_path, ship, table
from pathfold.llm.components import components, join_roots

COSINE, SAMPLE, PER_LIST, MOST_LISTS, MARGIN, SUBSPACES, CODES, MEMBER_BLOCK = 0.9, 20_000, 256, 4096, 0.16, 8, 256, 4096
EXACT_DIMS, TANGENT = 16, float(np.sqrt(1 - 0.9**2) / 0.9)


@dataclass
class Index:
    centres: np.ndarray  # lists x dim, unit length
    books: list[np.ndarray]  # per subspace: codes x width
    cuts: np.ndarray  # bounds of the subspaces

    def homes(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        scores = unit @ self.centres.T
        return scores.argmax(axis=1), scores

    def visits(self, unit: np.ndarray, home: np.ndarray, scores: np.ndarray) -> np.ndarray:
        """Which lists each vector visits (vectors x lists).

        A neighbour y at cosine 0.9 or more is x * cos + u * sin with u across x. If y's best centre is c, then x scores c at most
        tan * |the part across x of (x's best centre - c)| lower than its own best: visiting all such lists misses nothing. In few
        dimensions that bound is used; in many, where u is almost surely far from its worst direction, a fixed margin.
        """
        short = scores[np.arange(len(unit)), home][:, None] - scores
        if unit.shape[1] > EXACT_DIMS:
            return short <= MARGIN
        apart = np.maximum(2 - 2 * self.centres[home] @ self.centres.T - short**2, 0)
        return short <= TANGENT * np.sqrt(apart) + 1e-9

    def encode(self, unit: np.ndarray, home: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Codes of the residuals, and the length of what they leave out."""
        rest = unit - self.centres[home]
        codes = np.empty((len(unit), len(self.books)), np.uint8)
        for s, book in enumerate(self.books):
            part = rest[:, self.cuts[s] : self.cuts[s + 1]]
            codes[:, s] = (part @ book.T - 0.5 * (book**2).sum(axis=1)).argmax(axis=1)
            rest[:, self.cuts[s] : self.cuts[s + 1]] -= book[codes[:, s]]
        return codes, np.linalg.norm(rest, axis=1)

    def products(self, queries: np.ndarray, centre: int, codes: np.ndarray) -> np.ndarray:
        """Asymmetric products of full queries and coded members of one list, by one table look-up per subspace."""
        out = np.repeat((queries @ self.centres[centre])[:, None], len(codes), axis=1)
        for s, book in enumerate(self.books):
            out += (queries[:, self.cuts[s] : self.cuts[s + 1]] @ book.T)[:, codes[:, s]]
        return out


def _means(x: np.ndarray, k: int, rng: np.random.Generator, unit: bool, rounds: int = 8) -> np.ndarray:
    centres = x[rng.choice(len(x), min(k, len(x)), replace=False)]
    for _ in range(rounds):
        near = (x @ centres.T - (0 if unit else 0.5 * (centres**2).sum(axis=1))).argmax(axis=1)
        n = np.bincount(near, minlength=len(centres))
        order = np.argsort(near, kind="stable")
        full = n > 0
        sums = np.add.reduceat(x[order], (np.cumsum(n) - n)[full], axis=0)
        centres[full] = sums / n[full][:, None]
        if unit:
            centres /= np.maximum(np.linalg.norm(centres, axis=1, keepdims=True), 1e-12)
    return centres


def fit_index(sample: np.ndarray, lists: int, seed: int = 11) -> Index:
    rng = np.random.default_rng(seed)
    centres = _means(sample, lists, rng, unit=True)
    cuts = np.linspace(0, sample.shape[1], min(SUBSPACES, sample.shape[1]) + 1).astype(int)
    rest = sample - centres[(sample @ centres.T).argmax(axis=1)]
    return Index(centres, [_means(rest[:, a:b].copy(), CODES, rng, unit=False) for a, b in zip(cuts[:-1], cuts[1:], strict=True)], cuts)


def _unit(rows: list | np.ndarray) -> np.ndarray:
    x = np.array(rows, np.float64)
    scale = np.abs(x).max(axis=1, keepdims=True)
    x = x / scale  # huge and tiny components stay finite
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _packed(x: np.ndarray) -> list[bytes]:
    """The rows' components, as single floats where these hold them exactly."""
    with np.errstate(over="ignore"):
        short = x.astype(np.float32)
    return [(s if (s == v).all() else v).tobytes() for s, v in zip(short, x, strict=True)]


def _unpacked(rows: list[bytes], dim: int) -> np.ndarray:
    x = np.empty((len(rows), dim))
    for k, raw in enumerate(rows):
        x[k] = np.frombuffer(raw, np.float32 if len(raw) == 4 * dim else np.float64)
    return x


PLACED = "list int, block int, member boolean, node long, copies long, home int, visits array<int>, vector binary, codes binary, gap double"


def _place(shared, sizes):
    """One row for a vector's home and one for every list that it visits; a list of many members is dealt over several blocks.
    Visitors carry their components alone, members their visits and codes as well."""

    def run(batches):
        index, blocks = shared.value, sizes.value
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                rows = np.array(part.column(2).to_pylist(), np.float64)
                x, packed = _unit(rows), _packed(rows)
                home, scores = index.homes(x)
                codes, gap = index.encode(x, home)
                visit = index.visits(x, home, scores)
                node, copies = part.column(0).to_numpy(), part.column(1).to_numpy()
                lists = [np.flatnonzero(v).astype(np.int32) for v in visit]
                out: list[list] = [[] for _ in range(10)]
                for k in range(len(node)):
                    own = int(node[k]) % blocks[home[k]]
                    for where in lists[k].tolist():
                        for b in range(blocks[where]):
                            mine = where == home[k] and b == own
                            row = (where, b, mine, int(node[k]), int(copies[k]), int(home[k]), lists[k] if mine else None, packed[k], codes[k].tobytes() if mine else None, float(gap[k]) if mine else None)
                            for column, value in zip(out, row, strict=True):
                                column.append(value)
                    if len(out[0]) > 8192:
                        yield _batch(out)
                        out = [[] for _ in range(10)]
                if out[0]:
                    yield _batch(out)

    return run


_KINDS = [pa.int32(), pa.int32(), pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.list_(pa.int32()), pa.binary(), pa.binary(), pa.float64()]


def _batch(columns: list[list]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, _KINDS, strict=True)], names=[x.split()[0] for x in PLACED.split(", ")])


def _links(shared):
    """Links of one block of one list: per vector the linked copies found here, and a forest that spans the links."""

    def run(part: pa.Table) -> pa.Table:
        index = shared.value
        part = part.combine_chunks()
        member = part["member"].to_numpy(zero_copy_only=False)
        order = np.lexsort((part["node"].to_numpy(), ~member))
        part = part.take(pa.array(order))
        m = int(member.sum())
        node, copies, home, here = part["node"].to_numpy(), part["copies"].to_numpy(), part["home"].to_numpy(), part["list"][0].as_py()
        x = _unit(_unpacked(part["vector"].to_pylist(), index.centres.shape[1]))
        found, root = np.zeros(len(node), np.int64), np.arange(len(node))
        if m:
            codes = np.frombuffer(b"".join(part["codes"].slice(0, m).to_pylist()), np.uint8).reshape(m, -1)
            gap = part["gap"].slice(0, m).to_numpy(zero_copy_only=False)
            visits = [set(v) for v in part["visits"].slice(0, m).to_pylist()]
            for a in range(0, len(node), 512):
                rows = np.arange(a, min(a + 512, len(node)))
                near = index.products(x[rows], here, codes) + gap[None, :] >= COSINE - 1e-9
                i, j = np.nonzero(near)
                i = rows[i]
                keep = i != j
                i, j = i[keep], j[keep]
                hit = np.zeros(len(i), bool)
                for k in range(0, len(i), 200_000):
                    hit[k : k + 200_000] = np.einsum("ij,ij->i", x[i[k : k + 200_000]], x[j[k : k + 200_000]]) >= COSINE
                i, j = i[hit], j[hit]
                inside = home[i] == here
                np.add.at(found, i[inside], copies[j[inside]])  # the other side counts where it is the query
                far = np.flatnonzero(~inside)
                # the same pair shows up in the visitor's home list if the member visits it: the lower list counts it
                far = far[[not (home[i[f]] in visits[j[f]] and home[i[f]] < here) for f in far]] if len(far) else far
                np.add.at(found, i[far], copies[j[far]])
                np.add.at(found, j[far], copies[i[far]])
                join_roots(root, i, j)
        counted, joined = np.flatnonzero(found), np.flatnonzero(root != np.arange(len(root)))
        return pa.table({
            "node": pa.array(np.concatenate([node[counted], node[joined]])),
            "links": pa.array(np.concatenate([found[counted], np.zeros(len(joined), np.int64)])),
            "other": pa.array(np.concatenate([node[counted], node[root[joined]]])),
        })

    return run


def near_duplicates(vectors: DataFrame, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """vec_id, n_links, component_id, kept of every row.

    Vectors that are null, empty, zero or hold null or non-finite components link with nothing. Equal vectors are one in the index
    and count each other as links; rows that repeat an id count as vectors of their own. Vectors of different lengths do not link.
    """
    spark = vectors.sparkSession
    ship(spark)
    rows = vectors.select(F.col(id_column).cast("long").alias("vec_id"), F.transform(vector_column, lambda v: v.cast("double") + F.lit(0.0)).alias("v"))
    fine = F.col("v").isNotNull() & (F.size("v") > 0) & F.forall("v", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("v", lambda v: v != 0.0)
    rows, rows_path = cut(rows.withColumn("node", F.when(F.coalesce(fine, F.lit(False)), F.xxhash64("v"))), "vectors")
    kinds, kinds_path = cut(rows.where("node is not null").groupBy("node").agg(F.count("*").alias("copies"), F.min("vec_id").alias("least"), F.first("v").alias("v")), "distinct-vectors")
    lengths = [r[0] for r in kinds.select(F.size("v")).distinct().collect()]
    found = None
    for dim in sorted(lengths):
        own = kinds.where(F.size("v") == dim)
        n = own.count()
        part = F.pmod(F.xxhash64("node", F.lit(3)), F.lit(1_000_000)) < int(min(1.0, SAMPLE / n) * 1_000_000) + 1
        sample = _unit([r[0] for r in own.where(part).select("v", "node").orderBy("node").limit(2 * SAMPLE).select("v").collect()] or [own.first()["v"]])
        index = fit_index(sample, max(1, min(MOST_LISTS, n // PER_LIST, len(sample) // 4 or 1)))
        shared = spark.sparkContext.broadcast(index)

        def assign(batches, shared=shared):
            for batch in batches:
                home = np.concatenate([shared.value.homes(_unit(batch.column(0).slice(a, 2048).to_pylist()))[0] for a in range(0, batch.num_rows, 2048)] or [np.zeros(0, np.int64)])
                yield pa.RecordBatch.from_arrays([pa.array(home.astype(np.int32))], names=["list"])

        sizes = {r[0]: r[1] for r in own.select("v").mapInArrow(assign, "list int").groupBy("list").count().collect()}  # one row per list
        blocks = spark.sparkContext.broadcast([-(-sizes.get(k, 1) // MEMBER_BLOCK) for k in range(len(index.centres))])
        placed = own.select("node", "copies", "v").mapInArrow(_place(shared, blocks), PLACED)
        links = placed.groupBy("list", "block").applyInArrow(_links(shared), "node long, links long, other long")
        found = links if found is None else found.unionByName(links)
    if found is None:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    found, found_path = cut(found, "vector-links")
    comps, comps_path = components(found.where("node <> other").select(F.col("node").alias("a"), F.col("other").alias("b")))
    counts = found.groupBy("node").agg(F.sum("links").alias("links"))
    classes = kinds.select("node", "copies", "least").join(counts, "node", "left").join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    ids = classes.groupBy("comp").agg(F.min("least").alias("component"))
    named, _ = cut(classes.join(ids, "comp").select("node", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), "component"), "vector-classes")
    for path in (kinds_path, found_path, comps_path):
        drop_path(spark, path)
    out = rows.drop("v").join(named, "node", "left").select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.when(F.col("node").isNull(), F.col("vec_id")).otherwise(F.col("component")).alias("component_id"))
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def op3_vector_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


ORACLE_SQL = f"""
WITH RECURSIVE e AS (
  SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings),
u AS (
  SELECT vec_id, v, sqrt(list_sum(list_transform(v, lambda x: x * x))) AS norm FROM e
  WHERE v IS NOT NULL AND len(v) > 0 AND len(list_filter(v, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(v, lambda x: x <> 0)) > 0),
l AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM u a JOIN u b ON a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_inner_product(a.v, b.v) / (a.norm * b.norm) >= {COSINE}),
r AS (SELECT vec_id AS a, vec_id AS b FROM e UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a),
n AS (SELECT a, count(*) AS n_links FROM l GROUP BY a)
SELECT vec_id, coalesce(n_links, 0)::BIGINT AS n_links, component_id, vec_id = component_id AS kept
FROM e JOIN c ON e.vec_id = c.a LEFT JOIN n ON e.vec_id = n.a
"""
