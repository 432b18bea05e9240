"""Growing in tasks: parts of a graph that no edge joins grow side by side, each by the same rounds, without a table or a shuffle per round.

Batches of edges first join what they hold into parts; vertices that lie in several of them link these. Where the links are few and no part
is large, a part's edges go to one task, which folds and chains them in whole numbers. All else is left to the rounds of joins.
"""

from __future__ import annotations

from weakref import WeakKeyDictionary

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import ALGEBRAS, PathAlgebra
from pathfold.operators.relation import normalise
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import cut, drop_path, ship

MOST_LINKS, MOST_EDGES, PAIRS, BATCH, CHUNK, ROWS = 1_000_000, 2_000, 2_000_000, 1 << 17, 1 << 18, 1 << 17
UNFOLDED = 64  # rounds of a frontier before it looks whether anything changed, where cycles that add are errors
DONE, CYCLE, OVERFLOW = -1, -2, -3
WHOLE = 1 << 63
_found: WeakKeyDictionary[DataFrame, DataFrame | None] = WeakKeyDictionary()  # the parts of a frame, for the methods that close it after the first


class NonAbsorptiveGraphError(ValueError):
    """A cycle of the graph adds to the label of a pair, so growing would not end."""


class _Overflow(ValueError):
    pass


def fits(edges: DataFrame, alg: PathAlgebra) -> bool:
    """Whether vertices and labels are whole numbers, folding picks the best label and chaining adds or takes the least."""
    kinds = dict(edges.dtypes)
    plain = ALGEBRAS.get(alg.name) is alg and alg.plus in (np.maximum, np.minimum) and alg.times in (np.add, np.minimum)
    return plain and kinds.get("label") == "bigint" and kinds["src"] == kinds["dst"] and kinds["src"] in ("bigint", "int")


def parts(i: np.ndarray, j: np.ndarray, n: int) -> np.ndarray:
    """The least vertex of the part of each of n vertices."""
    least = np.arange(n)
    while True:
        a, b = least[i], least[j]
        apart = a != b
        if not apart.any():
            return least
        np.minimum.at(least, np.maximum(a, b)[apart], np.minimum(a, b)[apart])
        while (above := least[least]).tobytes() != least.tobytes():
            least = above


def _fold(key: np.ndarray, x: np.ndarray, plus) -> tuple[np.ndarray, np.ndarray]:
    if not len(key):
        return key, x
    order = np.argsort(key)
    key = key[order]
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[first], plus.reduceat(x[order], first)


class Grower:
    """Relations over vertices 0 to n - 1 as sorted keys src * n + dst and their labels."""

    def __init__(self, key: np.ndarray, x: np.ndarray, n: int, alg: PathAlgebra):
        self.alg, self.n, self.edges = alg, n, _fold(key, x, alg.plus)
        self.starts = self.rows(self.edges[0])
        self.events: list[tuple[int, int]] = []  # products and pairs of each step that is metered

    def chain(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        if self.alg.times is np.add and len(a):
            most, least = int(a.max()) + int(b.max()), int(a.min()) + int(b.min())
            if most >= WHOLE or least < -WHOLE:
                raise _Overflow
        return self.alg.times(a, b)

    def rows(self, key: np.ndarray) -> np.ndarray:
        """Where the tuples of each source begin."""
        return np.concatenate([[0], np.cumsum(np.bincount(key // self.n, minlength=self.n))]) if self.n else np.zeros(1, np.int64)

    def compose(self, left, right) -> tuple[tuple[np.ndarray, np.ndarray], int]:
        """The folding composition, a bounded number of products at a time; whole sources, so that what is made needs no second fold."""
        (key, x), (rkey, rx), n = left, right, self.n
        start = self.starts if right is self.edges else self.rows(rkey)
        src, middle = np.divmod(key, n)
        count = start[middle + 1] - start[middle]
        some = np.flatnonzero(count)
        src, middle, x, count = src[some], middle[some], x[some], count[some]
        if not len(src):
            return (key[:0], x[:0]), 0
        ends, dst = np.cumsum(count), rkey % n
        new = np.flatnonzero(np.concatenate([src[1:] != src[:-1], [True]])) + 1  # where a source's tuples end
        whole, found, at = ends[new - 1], [], 0
        while at < len(src):
            made = int(ends[at - 1]) if at else 0
            fit = int(np.searchsorted(whole, made + CHUNK, "right")) - 1
            to = int(new[max(fit, int(np.searchsorted(new, at, "right")))])
            c = count[at:to]
            own = np.repeat(np.arange(at, to), c)
            k = np.arange(int(c.sum())) - np.repeat(np.cumsum(c) - c, c) + start[middle[own]]
            found.append(_fold(src[own] * n + dst[k], self.chain(x[own], rx[k]), self.alg.plus))
            at = to
        return tuple(map(np.concatenate, zip(*found, strict=True))), int(ends[-1])

    def union(self, known, new) -> tuple[tuple[np.ndarray, np.ndarray], np.ndarray]:
        """The folding union, and which tuples of `new` changed it."""
        (key, x), (nkey, nx) = known, new
        at = np.searchsorted(key, nkey)
        there = key[np.minimum(at, len(key) - 1)] == nkey if len(key) else np.zeros(len(nkey), bool)
        x, changed = x.copy(), ~there
        best = self.alg.plus(x[at[there]], nx[there])
        changed[there] = best != x[at[there]]
        x[at[there]] = best
        fresh = ~there
        return (np.insert(key, at[fresh], nkey[fresh]), np.insert(x, at[fresh], nx[fresh])), changed

    def meter(self, products: int, pairs) -> None:
        self.events.append((products, len(pairs[0])))

    def guard(self, r, with_unit: bool) -> None:
        if self.alg.growable or self.alg.absorbs is None:
            return
        x = r[1][np.equal(*np.divmod(r[0], self.n))]
        if not (x == self.alg.unit if with_unit else self.alg.absorbs(x)).all():
            raise NonAbsorptiveGraphError

    def identity(self) -> tuple[np.ndarray, np.ndarray]:
        v = np.unique(np.concatenate(np.divmod(self.edges[0], self.n)))
        return v * (self.n + 1), np.full(len(v), self.alg.unit, np.int64)

    def frontier(self, reflexive: bool):
        known = last = self.identity() if reflexive else self.edges
        lengths = 0 if reflexive else 1
        while True:
            last, products = self.compose(last, self.edges)
            lengths += 1
            self.meter(products, last)
            self.guard(last, False)
            if not len(last[0]):
                return known, len(self.events)
            known, changed = self.union(known, last)
            if not changed.any() and (self.alg.growable or lengths >= UNFOLDED):
                return known, len(self.events)

    def semi_naive(self, reflexive: bool):
        known = delta = self.identity() if reflexive else self.edges
        while True:
            step, products = self.compose(delta, self.edges)
            self.meter(products, step)
            self.guard(step, False)
            known, changed = self.union(known, step)
            if not changed.any():
                return known, len(self.events)
            key = step[0][changed]
            delta = key, known[1][np.searchsorted(known[0], key)]

    def doubling(self, reflexive: bool):
        known, step, rounds = self.identity() if reflexive else None, self.edges, 0
        while True:
            if known is None:
                known, changed, products = step, np.ones(len(step[0]), bool), 0
            else:
                grown, products = self.compose(known, step)
                if not reflexive:
                    grown, _ = self.union(step, grown)
                known, changed = self.union(known, grown)
            rounds += 1
            self.meter(products, known)
            self.guard(known, reflexive)
            if not changed.any():
                return known, rounds
            if self.alg.maximizing:
                at = np.minimum(np.searchsorted(known[0], step[0]), len(known[0]) - 1)
                keep = ~((known[0][at] == step[0]) & self.alg.better(known[1][at], step[1]))
                step = step[0][keep], step[1][keep]
            step, products = self.compose(step, step)
            self.meter(products, step)
            self.guard(step, False)
            if not len(step[0]):
                return known, rounds


def _padded(events: list[list[tuple[int, int]]], pairs: list[int], method: str) -> np.ndarray:
    """Events of runs side by side; squaring counts the pairs of runs that have ended as well."""
    total = np.zeros((max(map(len, events), default=0), 2), np.int64)
    for own, n in zip(events, pairs, strict=True):
        total[: len(own)] += np.array(own, np.int64).reshape(-1, 2)
        if method == "doubling":
            total[len(own) + len(own) % 2 :: 2, 1] += n
    return total


def _located(edges: DataFrame) -> DataFrame | None:
    """Edges with the least vertex of their part as `island`; None where the batches' parts are linked too often or a part is too large."""
    vertex, kept = dict(edges.dtypes)["src"], ["src", "dst", "label"]

    def locate(batches):
        def joined(held):
            t = pa.Table.from_batches(held).combine_chunks()
            src, dst = t.column("src").to_numpy(), t.column("dst").to_numpy()
            v, codes = np.unique(np.concatenate([src, dst]), return_inverse=True)
            island = v[parts(codes[: len(src)], codes[len(src) :], len(v))[codes[: len(src)]]]
            yield from t.append_column("island", pa.array(island)).to_batches(ROWS)

        held, size = [], 0
        for b in batches:
            held.append(b)
            size += b.num_rows
            if size >= BATCH:
                yield from joined(held)
                held, size = [], 0
        if size:
            yield from joined(held)

    spark = edges.sparkSession
    rows, path = cut(edges.select(kept).mapInArrow(locate, f"src {vertex}, dst {vertex}, label bigint, island {vertex}"), "islands")
    ends = rows.select(F.col("src").alias("v"), "island").union(rows.select(F.col("dst").alias("v"), "island"))
    linked = ends.groupBy("v").agg(F.min("island").alias("first"), F.max("island").alias("last")).where("first <> last").select("v", "first")
    contested, where = cut(linked, "linked")
    few = contested.count() <= MOST_LINKS
    links = ends.join(F.broadcast(contested), "v").where("island <> first").select("first", "island").distinct().toArrow() if few and not contested.isEmpty() else None
    drop_path(spark, where)
    if links is not None and links.num_rows:
        a, b = links.column("first").to_numpy(), links.column("island").to_numpy()
        v, codes = np.unique(np.concatenate([a, b]), return_inverse=True)
        to = v[parts(codes[: len(a)], codes[len(a) :], len(v))]
        named = spark.createDataFrame(pa.table({"island": v, "to": to})).select(F.col("island").cast(vertex), F.col("to").cast(vertex))
        rows = rows.join(F.broadcast(named), "island", "left").select(*kept, F.coalesce("to", "island").alias("island"))
    size = rows.groupBy("island").count().agg(F.max("count").alias("most"), F.sum("count").alias("all")).first() if few else None
    if not few or (size["most"] or 0) > MOST_EDGES:
        drop_path(spark, path)
        return None
    n = size["all"] or 0
    tasks = max(1, -(-n // 100_000), min(spark.sparkContext.defaultParallelism, -(-n // 10_000)))
    return rows.repartition(tasks, "island")


def closed(edges: DataFrame, alg: PathAlgebra, method: str, reflexive: bool) -> ClosureResult | None:
    """The closure by `frontier`, `semi_naive` or `doubling` where parts fit into tasks, else None."""
    if not fits(edges, alg):
        return None
    spark = edges.sparkSession
    ship(spark)
    normalise(edges, alg)  # refuses what it refuses
    meter = Meter(method=method)
    if edges not in _found:
        _found[edges] = _located(edges.select("src", "dst", "label").na.drop())
    rows = _found[edges]
    if rows is None:
        return None
    kind = dict(edges.dtypes)["src"]
    schema = pa.schema([("src", number := pa.int64() if kind == "bigint" else pa.int32()), ("dst", number), ("label", pa.int64())])
    told = pa.schema([("event", pa.int32()), ("products", pa.int64()), ("pairs", pa.int64()), ("task", pa.int32())])
    zero = None if alg.zero is None or abs(alg.zero) == np.inf else alg.zero

    def slices(batches):
        """Whole parts, as many at a time as make at most PAIRS pairs."""
        if not sum(b.num_rows for b in batches):
            return
        t = pa.Table.from_batches(batches)
        src, dst, x, island = (t.column(c).to_numpy().astype(np.int64) for c in ("src", "dst", "label", "island"))
        order = np.argsort(island, kind="stable")
        src, dst, x, island = src[order], dst[order], x[order], island[order]
        first = np.flatnonzero(np.concatenate([[True], island[1:] != island[:-1]]))
        last = np.append(first[1:], len(src))
        most = np.cumsum((last - first + 1) ** 2)  # a part of so many edges has one vertex more at most
        at = 0
        while at < len(first):
            to = max(at + 1, int(np.searchsorted(most, (most[at - 1] if at else 0) + PAIRS, "right")))
            own = slice(first[at], last[to - 1])
            yield src[own], dst[own], x[own]
            at = to

    def grown(batches):
        for src, dst, x in slices(list(batches)):
            v, codes = np.unique(np.concatenate([src, dst]), return_inverse=True)
            n = len(v)
            key, x = _fold(codes[: len(src)] * n + codes[len(src) :], x, alg.plus)
            if zero is not None:
                key, x = key[x != zero], x[x != zero]
            grower = Grower(key, x, n, alg)
            yield v, grower, *getattr(grower, method)(reflexive)

    def closure(batches):
        for v, _, (key, x), _ in grown(batches):
            for k in range(0, len(key), ROWS):
                i, j = np.divmod(key[k : k + ROWS], len(v))
                yield pa.RecordBatch.from_arrays([pa.array(v[i]).cast(number), pa.array(v[j]).cast(number), pa.array(x[k : k + ROWS])], schema=schema)

    def costs(batches):
        events, sizes, rounds, task = [], [], 0, TaskContext.get().partitionId()
        try:
            for _, grower, (key, _), own in grown(batches):
                events.append(grower.events)
                sizes.append(len(key))
                rounds = max(rounds, own)
            rows = [(k, *e) for k, e in enumerate(_padded(events, sizes, method).tolist())] + [(DONE, rounds, sum(sizes))]
        except NonAbsorptiveGraphError:
            rows = [(CYCLE, 0, 0)]
        except _Overflow:
            rows = [(OVERFLOW, 0, 0)]
        yield pa.RecordBatch.from_pylist([dict(zip(told.names, (*r, task), strict=True)) for r in rows], schema=told)

    # the rows are grown again where they are read: that takes less time than to write and read them
    tasks: dict[int, dict] = {}
    said = rows.mapInArrow(costs, "event int, products bigint, pairs bigint, task int").collect()
    if any(r.event == CYCLE for r in said):
        raise NonAbsorptiveGraphError(f"a cycle adds to {alg.name}; use a direct method")
    if any(r.event == OVERFLOW for r in said):
        raise OverflowError(f"{alg.name}: a label beyond the whole numbers of a bigint")
    for r in said:
        tasks.setdefault(r.task, {})[r.event] = r.products, r.pairs
    total = _padded([[t[k] for k in sorted(t) if k >= 0] for t in tasks.values()], [t[DONE][1] for t in tasks.values()], method)
    for products, made in total.tolist():
        meter.times_ops += products
        meter.derivations += products
        meter.plus_ops += max(0, products - made)
    meter.rounds = max((t[DONE][0] for t in tasks.values()), default=0)
    return ClosureResult(rows.mapInArrow(closure, f"src {kind}, dst {kind}, label bigint"), meter.done(sum(t[DONE][1] for t in tasks.values())))
