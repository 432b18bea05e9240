"""Direct closure for any closed semiring: elimination per component in one task, in blocks across the cluster, or by levels."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions import kernels
from pathfold.functions.algebra import INF, WIDEST_UNIT, PathAlgebra, reachability
from pathfold.functions.kernels import Counts
from pathfold.functions.properties import levels
from pathfold.operators import connections
from pathfold.operators.relation import fold_union, identity, normalise, products, vertices
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import cut, drop_path, ship

DENSE_LIMIT, TUPLE_LIMIT, SLICE_TUPLES, BLOCK, PANEL_BYTES = 2000, 1_000_000, 10_000, 256, 64 << 20


def _back(values: np.ndarray, label_type: str):
    """Matrix labels as column values; in whole-number columns infinity has no place except as the widest unit."""
    if label_type == "bigint":
        if any(x == -INF for x in values.tolist()):
            raise OverflowError("minus infinity in a bigint label")
        return [WIDEST_UNIT if x >= 9.2e18 else int(x) for x in values]
    return values.tolist()


def _rounded(values, alg: PathAlgebra) -> bool:
    """Whether whole numbers among these may have been rounded as floats."""
    return any(kernels.EXACT < abs(x) < 9.2e18 for x in values)


def _matrix_closure(cells: list[tuple], n: int, method: str, alg: PathAlgebra, star: bool, reflexive: bool, label_type: str, counts: Counts) -> np.ndarray:
    """In machine numbers; bigint labels beyond 2**53, given or made, are closed in Python's whole numbers instead."""
    run = kernels.pivot if method == "pivot" else kernels.two_pass
    if label_type != "bigint" or alg.dtype is not np.float64:
        return run(kernels.matrix(cells, n, alg), alg, star, reflexive, counts)
    if not _rounded((x for *_, x in cells), alg):
        a = run(kernels.matrix(cells, n, alg), alg, star, reflexive, own := Counts())
        if not _rounded(a[np.isfinite(a)].tolist(), alg):
            counts.add(own)
            return a
    return run(kernels.matrix([(i, j, int(x)) for i, j, x in cells], n, alg, object), alg, star, reflexive, counts)


def _kernel(method: str, alg: PathAlgebra, star: bool, reflexive: bool, label_type: str, sources=None):
    """Rows of a bucket of components to rows of their closures, with the operation counts on each component's first row."""

    def close(src: list, dst: list, labels: list, counts: Counts) -> tuple[list, list, list]:
        if method in ("pivot", "two_pass"):
            names = sorted(set(src) | set(dst))
            place = {v: i for i, v in enumerate(names)}
            cells = [(place[i], place[j], x) for i, j, x in zip(src, dst, labels, strict=True)]
            a = _matrix_closure(cells, len(names), method, alg, star, reflexive and alg.unit is not None, label_type, counts)
            i, j = np.nonzero(np.asarray(a != alg.zero, bool))
            return [names[k] for k in i], [names[k] for k in j], _back(a[i, j], label_type)
        rows = list(zip(src, dst, labels, strict=True))
        if alg.dtype is object:
            sets: dict = {}
            for i, j, x in rows:
                sets.setdefault((i, j), set()).add(tuple(x.values()) if isinstance(x, dict) else tuple(x))
            rows = [(i, j, frozenset(x)) for (i, j), x in sets.items()]
        if method == "settle":
            found = kernels.settle(rows, alg, reflexive, sources, counts)
        else:
            found = kernels.two_pass_tuples(rows, alg, star, reflexive, counts)
        if alg.dtype is object:
            as_label = (lambda x: {"dep": x[0], "arr": x[1]}) if "dep" in label_type else list
            found = [(i, j, as_label(x)) for i, j, xs in found for x in sorted(xs)]
        out = [list(x) for x in zip(*found, strict=True)] or [[], [], []]
        return (out[0], out[1], [int(x) for x in out[2]]) if label_type == "bigint" else tuple(out)

    def run(bucket: pd.DataFrame) -> pd.DataFrame:
        codes, names = pd.factorize(bucket["component"])
        order = np.argsort(codes, kind="stable")
        ends = np.searchsorted(codes[order], np.arange(len(names) + 1))
        src, dst, labels = (bucket[c].take(order).tolist() for c in ("src", "dst", "label"))
        columns: dict[str, list] = {c: [] for c in ("component", "src", "dst", "label", *COSTS)}
        for k, name in enumerate(names):
            counts, part = Counts(), slice(ends[k], ends[k + 1])
            out = close(src[part], dst[part], labels[part], counts)
            n = len(out[0])
            for c, values in zip(("src", "dst", "label"), out, strict=True):
                columns[c] += values
            columns["component"] += [name] * n
            for c in COSTS:
                columns[c] += [getattr(counts, c), *[0] * (n - 1)] if n else []
        return pd.DataFrame({c: pd.Series(v, dtype=object) if c == "label" else v for c, v in columns.items()})

    return run


COSTS = ("plus", "times", "stars", "queue", "guard", "settled")


def by_component(edges: DataFrame, alg: PathAlgebra, method: str, component: str | None = None, star: bool | None = None, reflexive: bool = True, sources: set | None = None) -> ClosureResult:
    """Close every component alone, many small ones in a task. Without a component column the whole graph is one, and its size is checked.

    Vertices need to be ordered and unique within their component only. Components of one hash bucket share a task; a task holds its bucket.
    """
    spark = edges.sparkSession
    ship(spark)
    meter = Meter(method=method)
    star = not alg.absorptive if star is None else star
    if component:
        rows = edges.where("src is not null and dst is not null").select(F.col(component).alias("component"), "src", "dst", "label")
        if alg.fold is not None:
            rows = rows.groupBy("component", "src", "dst").agg(alg.fold(F.col("label")).alias("label"))
        else:
            rows = rows.distinct()
        buckets = 8 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    else:
        rows, _ = cut(normalise(edges, alg), "edges")
        if method in ("pivot", "two_pass"):
            size = vertices(rows).count()
            if size > DENSE_LIMIT:
                raise ValueError(f"{size} vertices in one matrix; use pivot_blocked or name a component column")
        elif method == "two_pass_tuples" and star and sources is None and connections.fits(rows, alg):
            return connections.closed(rows, alg, method)
        elif (size := rows.count()) > TUPLE_LIMIT and method == "two_pass_tuples" and alg.dtype is not object and sources is None:
            return _by_slices(rows, alg, star, reflexive, size)
        elif size > TUPLE_LIMIT:
            raise ValueError(f"{size} tuples in one task; grow, settle in batches, or name a component column")
        rows, buckets = rows.withColumn("component", F.lit(0)), 1
    kinds = {f.name: f.dataType.simpleString() for f in rows.schema}
    schema = f"component {kinds['component']}, src {kinds['src']}, dst {kinds['dst']}, label {kinds['label']}, " + ", ".join(f"{c} long" for c in COSTS)
    dealt = rows.groupBy(F.pmod(F.xxhash64("component"), F.lit(buckets)).alias("bucket"))
    found, _ = cut(dealt.applyInPandas(_kernel(method, alg, star, reflexive, kinds["label"], sources), schema), "direct")
    return _metered(found, meter, component)


def _metered(found: DataFrame, meter: Meter, component: str | None) -> ClosureResult:
    cost = found.agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in COSTS], F.count("*").alias("n")).first()
    meter.plus_ops, meter.times_ops, meter.star_ops, meter.queue_ops, meter.derivations, meter.rounds = cost["plus"], cost["times"], cost["stars"], cost["queue"], cost["times"], 1
    meter.guard_ops, meter.settled = cost["guard"], cost["settled"]
    per = found.groupBy("component").agg(*[F.sum(c).alias(c) for c in COSTS], F.count("*").alias("pairs"))
    return ClosureResult(found.select(*(["component"] if component else []), "src", "dst", "label"), meter.done(cost["n"]), per)


def _by_slices(rows: DataFrame, alg: PathAlgebra, star: bool, reflexive: bool, size: int) -> ClosureResult:
    """The tuple method on more tuples than a task holds: for each range of targets all tuples on paths to them, or for each range of
    sources all on paths from them, closed in a task of its own that keeps the range's pairs. Refused where such a part is too large too.
    """
    from pathfold.operators import growing

    spark = rows.sparkSession
    width = max(1, -(-size // SLICE_TUPLES))
    ids, _ = cut(_numbered(vertices(rows)), "vertex-ids")
    slices = ids.select("v", F.floor(F.col("id") * width / F.lit(ids.count())).cast("int").alias("slice"))
    plain = rows.select("src", "dst").withColumn("label", F.lit(True))
    kind = rows.schema["label"].dataType.simpleString()
    for end, backward in (("dst", True), ("src", False)):
        start = slices.select(*[F.col(c).alias(n) for c, n in zip(("v", "slice") if backward else ("slice", "v"), ("src", "dst"), strict=True)], F.lit(True).alias("label"))
        reached = growing.semi_naive(plain, reachability, start=start, backward=backward).df
        reached = reached.select(F.col("src" if backward else "dst").alias(end), F.col("dst" if backward else "src").alias("component"))
        own = slices.select(F.col("v").alias(end), F.col("slice").alias("home"))
        parts, _ = cut(rows.join(reached, end).join(own, end).select("component", "src", "dst", "label", (F.col("home") == F.col("component")).alias("own")), "slices")
        if parts.groupBy("component").count().agg(F.max("count")).first()[0] <= TUPLE_LIMIT:
            break
    else:
        raise ValueError(f"{size} tuples in one task; grow, settle in batches, or name a component column")
    close = _kernel("two_pass_tuples", alg, star, False, kind)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        out = close(part)
        kept = out[out[end].isin(part[end][part["own"]])].reset_index(drop=True)
        for c in COSTS:
            total, kept[c] = out[c].sum(), 0
            kept.loc[kept.index[:1], c] = total
        return kept

    ends = rows.schema["src"].dataType.simpleString()
    found, _ = cut(parts.groupBy("component").applyInPandas(run, f"component int, src {ends}, dst {ends}, label {kind}, " + ", ".join(f"{c} long" for c in COSTS)), "direct")
    result = _metered(found, Meter(method="two_pass_tuples"), None)
    if not reflexive or alg.unit is None:
        return result
    loops = fold_union(result.df.where("src = dst"), identity(rows, alg), alg)
    df = result.df.where("src <> dst").unionByName(loops)
    return ClosureResult(df, result.meter.done(df.count()), result.costs)


def pivot(edges: DataFrame, alg: PathAlgebra, **options) -> ClosureResult:
    return by_component(edges, alg, "pivot", **options)


def two_pass(edges: DataFrame, alg: PathAlgebra, **options) -> ClosureResult:
    return by_component(edges, alg, "two_pass", **options)


def two_pass_tuples(edges: DataFrame, alg: PathAlgebra, **options) -> ClosureResult:
    return by_component(edges, alg, "two_pass_tuples", **options)


def _multiply(x: np.ndarray, y: np.ndarray, alg: PathAlgebra) -> np.ndarray:
    out = np.full((x.shape[0], y.shape[1]), alg.zero, dtype=alg.dtype)
    for k in range(x.shape[1]):
        rows = np.flatnonzero(x[:, k] != alg.zero)
        if len(rows):
            out[rows] = alg.plus(out[rows], alg.times(x[rows, k][:, None], y[k][None, :]))
    return out


def pivot_blocked(edges: DataFrame, alg: PathAlgebra, block: int = BLOCK, reflexive: bool = True) -> ClosureResult:
    """Elimination over blocks of a numbered adjacency matrix: per pivot block its closure (one small block), then all block pairs it joins.

    Zero blocks are not stored. Works for numeric and Boolean labels; memory per task is a few blocks. The pivot's row panel is sent to
    all tasks while it is small; beyond that each block pair is joined by its block numbers. Bigint labels beyond 2**53 are refused.
    """
    spark = edges.sparkSession
    ship(spark)
    meter = Meter(method="pivot_blocked")
    rows = normalise(edges, alg)
    kind = dict(rows.dtypes)["label"]
    ids, _ = cut(_numbered(vertices(rows)), "vertex-ids")
    placed = rows.join(ids.select(F.col("v").alias("src"), F.col("id").alias("i")), "src").join(ids.select(F.col("v").alias("dst"), F.col("id").alias("j")), "dst")
    placed = placed.select(F.floor(F.col("i") / block).cast("int").alias("bi"), F.floor(F.col("j") / block).cast("int").alias("bj"), (F.col("i") % block).cast("int").alias("i"), (F.col("j") % block).cast("int").alias("j"), F.col("label").cast("boolean" if alg.dtype is np.bool_ else "double").alias("label"))
    schema = "bi int, bj int, cells binary"
    load = lambda raw: np.frombuffer(raw, dtype=alg.dtype).reshape(block, block)

    if kind == "bigint" and not rows.where((F.abs("label") > kernels.EXACT) & (F.col("label") != WIDEST_UNIT)).isEmpty():
        raise OverflowError("labels beyond 2**53; use two_pass_tuples, settle or growing")

    def dense(g: pd.DataFrame) -> pd.DataFrame:
        a = np.full((block, block), alg.zero, dtype=alg.dtype)
        a[g["i"], g["j"]] = g["label"]
        return pd.DataFrame({"bi": [g["bi"].iloc[0]], "bj": [g["bj"].iloc[0]], "cells": [a.tobytes()]})

    def fold(g: pd.DataFrame) -> pd.DataFrame:
        a = load(g["cells"].iloc[0])
        for raw in g["cells"].iloc[1:]:
            a = alg.plus(a, load(raw))
        return pd.DataFrame({"bi": [g["bi"].iloc[0]], "bj": [g["bj"].iloc[0]], "cells": [np.asarray(a, alg.dtype).tobytes()]})

    blocks, path = cut(placed.groupBy("bi", "bj").applyInPandas(dense, schema), "blocks")
    count = -(-ids.count() // block)
    for k in range(count):
        own = blocks.where((F.col("bi") == k) & (F.col("bj") == k)).collect()  # one block, of fixed size
        star = np.full((block, block), alg.zero, dtype=alg.dtype) if not own else load(own[0]["cells"]).copy()
        star = kernels.pivot(star, alg, reflexive=True)
        shared = spark.sparkContext.broadcast(star)

        def through(frames, shared=shared):
            for frame in frames:
                out = [_multiply(_multiply(load(x), shared.value, alg), load(y), alg).astype(alg.dtype).tobytes() for x, y in zip(frame["left"], frame["right"], strict=True)]
                yield pd.DataFrame({"bi": frame["bi"], "bj": frame["bj"], "cells": out})

        left = blocks.where(F.col("bj") == k).select("bi", F.col("cells").alias("left"))
        right = blocks.where(F.col("bi") == k).select("bj", F.col("cells").alias("right"))
        added = _block_pairs(left, right, block * block * np.dtype(alg.dtype).itemsize).mapInPandas(through, schema)
        following, new = cut(blocks.unionByName(added).groupBy("bi", "bj").applyInPandas(fold, schema), "blocks")
        drop_path(spark, path)
        shared.destroy()
        blocks, path = following, new
        meter.rounds += 1

    def cells(frames):
        for frame in frames:
            for bi, bj, raw in zip(frame["bi"], frame["bj"], frame["cells"], strict=True):
                a = load(raw)
                i, j = np.nonzero(a != alg.zero)
                if kind == "bigint" and _rounded(a[i, j][np.isfinite(a[i, j])].tolist(), alg):
                    raise OverflowError("labels beyond 2**53; use two_pass_tuples, settle or growing")
                yield pd.DataFrame({"i": i + bi * block, "j": j + bj * block, "label": _back(a[i, j].astype(float), kind) if kind == "bigint" else a[i, j]})

    out = blocks.mapInPandas(cells, f"i long, j long, label {kind}")
    out = out.join(ids.select(F.col("v").alias("src"), F.col("id").alias("i")), "i").join(ids.select(F.col("v").alias("dst"), F.col("id").alias("j")), "j").select("src", "dst", "label")
    if reflexive:
        out = fold_union(out, identity(rows, alg), alg)
    out, _ = cut(out, "closure")
    return ClosureResult(out, meter.done(out.count()))


def _block_pairs(left: DataFrame, right: DataFrame, size: int, limit: int = PANEL_BYTES) -> DataFrame:
    """Every block of the pivot's column panel beside every block of its row panel."""
    names = [r[0] for r in right.select("bj").collect()]  # block numbers alone
    if len(names) * size <= limit:
        return left.crossJoin(F.broadcast(right)).select("bi", "bj", "left", "right")
    dealt = left.withColumn("bj", F.explode(F.array(*[F.lit(n).cast("int") for n in names])))
    return dealt.join(right.hint("shuffle_hash"), "bj").select("bi", "bj", "left", "right")


def _numbered(v: DataFrame) -> DataFrame:
    """Dense numbers from 0 in order of the vertices: positions within range partitions plus the partitions' offsets."""
    from pyspark.sql import Window

    ranged, _ = cut(v.repartitionByRange(max(1, v.sparkSession.sparkContext.defaultParallelism), "v").withColumn("p", F.spark_partition_id()), "vertices")
    sizes = ranged.groupBy("p").agg(F.count("*").alias("n"))
    sizes = sizes.withColumn("before", F.sum("n").over(Window.orderBy("p")) - F.col("n"))  # one row per partition
    return ranged.join(F.broadcast(sizes), "p").withColumn("id", F.row_number().over(Window.partitionBy("p").orderBy("v")) - 1 + F.col("before")).select("v", F.col("id").cast("long"))


def by_levels(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True) -> ClosureResult:
    """Acyclic graphs, level by level from the top: paths to a level's vertices extend finished ones, so each level only adds rows."""
    meter, spark = Meter(method="by_levels"), edges.sparkSession
    rows, _ = cut(normalise(edges, alg), "edges")
    order, acyclic, _ = levels(rows)
    if not acyclic:
        raise ValueError("the graph has a cycle")
    order, _ = cut(order, "levels")
    deepest = order.agg(F.max("level")).first()[0] or 0
    done, path = cut(identity(rows, alg), "closure")
    schema, parts = done.schema, [path]
    ranked, _ = cut(rows.join(order.withColumnRenamed("v", "dst"), "dst").select("src", "dst", "label", "level"), "ranked")
    for level in range(1, deepest + 1):
        step = ranked.where(F.col("level") == level).drop("level")
        # no finished pair ends at this level yet but the empty paths, which no path of an acyclic graph equals
        grown, path = cut(alg.folded(meter.watch(products(done, step, alg))), "closure")
        meter.rounds += 1
        meter.settle(grown.count())
        parts.append(path)
        done = spark.read.schema(schema).parquet(*parts)
    if not reflexive:
        done = done.where("src <> dst")
    return ClosureResult(done, meter.done(done.count()))
