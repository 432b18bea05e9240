"""Closures over edges that arrive: windows and sessions of steps, per-user chains, and an incrementally kept closure."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pathfold.functions.algebra import PathAlgebra
from pathfold.operators import growing
from pathfold.operators.relation import fold_union, identity, normalise, products
from pathfold.runtime import cut, fresh_path, ship


def event_stream(spark: SparkSession, d: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a stream, one file a batch."""
    ship(spark)
    table = spark.read.parquet(f"{d}/events.parquet")
    stream = spark.readStream.schema(table.schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{d}/events.parquet*")
    # event times carry no zone; they count as UTC in whatever zone the session has
    return stream.withColumn("ts", F.expr("timestamp_micros(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', cast(ts AS TIMESTAMP_NTZ)))"))


def _utc(column: str) -> F.Column:
    return F.expr(f"cast(timestampadd(MICROSECOND, unix_micros({column}), TIMESTAMP_NTZ'1970-01-01 00:00:00') AS STRING)")


def drain(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Run the stream over what is there and read its result back from the shared folder."""
    spark = stream.sparkSession
    out, marks = fresh_path(spark, f"stream-{name}"), fresh_path(spark, f"marks-{name}")
    if mode == "append":
        query = stream.writeStream.format("parquet").outputMode("append").option("checkpointLocation", marks).trigger(availableNow=True).start(out)
    else:
        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(out)

        query = stream.writeStream.outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def tumbling(spark: SparkSession, d: str, width: str = "1 day", slide: str | None = None) -> DataFrame:
    s = event_stream(spark, d).withWatermark("ts", "1 hour")
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    counted = s.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(_utc("w.start").alias("starts"), "event_type", "n")
    return drain(counted, "complete", "windows")


def sessions(spark: SparkSession, d: str, gap: str = "2 days") -> DataFrame:
    s = event_stream(spark, d).withWatermark("ts", "1 hour")
    counted = s.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", _utc("w.start").alias("starts"), "n")
    return drain(counted, "complete", "sessions")


def deduplicated(spark: SparkSession, d: str) -> DataFrame:
    """Every event twice in the input, once in the output. The state keeps every id, so events may come in any order of time."""
    s = event_stream(spark, d)
    twice = s.unionByName(event_stream(spark, d)).dropDuplicates(["event_id"])
    return drain(twice.select("event_id", "user_id"), "append", "dedup")


CHAIN = "user_id long, events long, total long"


def user_chains(spark: SparkSession, d: str) -> DataFrame:
    """Running chain label (sum of whole-number values) of each user's events, kept as state between batches."""

    def grow(key, frames, state: GroupState):
        events, total = state.get if state.exists else (0, 0)
        for frame in frames:
            events, total = events + len(frame), total + int(frame["whole"].sum())
        state.update((events, total))
        yield pd.DataFrame({"user_id": [key[0]], "events": [events], "total": [total]})

    s = event_stream(spark, d).select("user_id", F.floor("value").cast("long").alias("whole"))
    chained = s.groupBy("user_id").applyInPandasWithState(grow, CHAIN, "events long, total long", "update", GroupStateTimeout.NoTimeout)
    out, marks = fresh_path(spark, "stream-chains"), fresh_path(spark, "marks-chains")
    query = chained.writeStream.outputMode("update").option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(lambda b, i: b.withColumn("batch", F.lit(i)).write.mode("append").parquet(out)).start()
    query.awaitTermination()
    rows = spark.read.schema(CHAIN + ", batch int").parquet(out)
    return rows.groupBy("user_id").agg(F.max(F.struct("batch", "events", "total")).alias("l")).select("user_id", "l.events", "l.total")


def add_edges(known: DataFrame, added: DataFrame, alg: PathAlgebra) -> DataFrame:
    """The closure after an insertion, from the closure before it: paths use new edges any number of times. Idempotent, absorptive algebras only."""
    if not (alg.idempotent and alg.absorptive):
        raise growing.NotIdempotentError(alg.name)
    added, _ = cut(normalise(added, alg), "added")
    known, _ = cut(fold_union(known, identity(added, alg), alg), "known")
    # between two new edges lies an old path: close the small graph of new edges joined by old paths
    bridge = alg.folded(products(added, known, alg))
    inner = growing.doubling(bridge.join(added.select("src").distinct().withColumnRenamed("src", "dst"), "dst", "left_semi").select("src", "dst", "label"), alg).df if not added.isEmpty() else None
    if inner is None:
        return known
    through = alg.folded(products(fold_union(inner, identity(added, alg), alg), bridge, alg))
    out, _ = cut(fold_union(known, alg.folded(products(known, through, alg)), alg), "known")
    return out


def _version(spark: SparkSession, folder: str, below: int | None = None) -> int | None:
    """The last whole version of a closure in its folder, before the given number."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(folder)
    store = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not store.exists(path):
        return None
    done = [int(f.getPath().getName()[1:]) for f in store.listStatus(path) if store.exists(jvm.org.apache.hadoop.fs.Path(f.getPath(), "_SUCCESS"))]
    return max((v for v in done if below is None or v < below), default=None)


def incremental_closure(stream: DataFrame, alg: PathAlgebra, schema: str = "src long, dst long, label boolean", folder: str | None = None, marks: str | None = None) -> DataFrame:
    """Keep the closure of a stream of edges batch by batch; each version is a table of its own, so a repeated batch is harmless.

    `folder` holds the versions and `marks` the stream's progress; with the same two folders a stopped stream goes on where it was.
    The version before a batch is read from the folder, not remembered. Without folders the run has fresh ones.
    """
    spark = stream.sparkSession
    folder, marks = folder or fresh_path(spark, "closure-versions"), marks or fresh_path(spark, "marks-closure")

    def take(batch: DataFrame, number: int) -> None:
        before = _version(spark, folder, number)
        known = spark.createDataFrame([], schema) if before is None else spark.read.schema(schema).parquet(f"{folder}/v{before}")
        add_edges(known, batch, alg).write.mode("overwrite").parquet(f"{folder}/v{number}")

    stream.writeStream.option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(take).start().awaitTermination()
    last = _version(spark, folder)
    return spark.read.schema(schema).parquet(f"{folder}/v{last}") if last is not None else spark.createDataFrame([], schema)


def late_events(spark: SparkSession, d: str, width: str = "1 day", patience: str = "2 hours") -> DataFrame:
    """Events per window with a watermark: the table's events first, then each again as a straggler of an ended window, which is dropped.

    The stragglers come in a later batch, when the watermark (the latest time seen less the patience) has passed all windows but the last
    ones; those windows still take theirs in. Returns starts, n and the stragglers taken in, of closed windows and open ones alike.
    """
    ship(spark)
    table = spark.read.parquet(f"{d}/events.parquet").select("event_id", F.expr("timestamp_micros(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', cast(ts AS TIMESTAMP_NTZ)))").alias("ts"))
    path = fresh_path(spark, "late-events")
    # file times order the batches: the table, a mark of the latest time that moves the watermark on, the stragglers
    for late in (0, 1):
        table.withColumn("late", F.lit(late)).coalesce(1).write.mode("append").parquet(path)
        if not late:
            table.agg(F.max("ts").alias("ts")).select(F.lit(-1).cast("long").alias("event_id"), "ts", F.lit(2).alias("late")).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema("event_id long, ts timestamp, late int").option("maxFilesPerTrigger", 1).parquet(path)
    w = F.window("ts", width)
    counted = stream.withWatermark("ts", patience).groupBy(w.alias("w")).agg(F.count(F.when(F.col("late") == 0, 1)).alias("n"), F.count(F.when(F.col("late") == 1, 1)).alias("stragglers"))
    return drain(counted.select(_utc("w.start").alias("starts"), "n", "stragglers"), "append", "late")
