"""Harmonic packing of tokenised documents into sequences of a fixed capacity.

Lengths fall into reciprocal classes: class j takes lengths in (capacity/(j+1), capacity/j], and each of its sequences takes j pieces.
A document is first cut into full sequences; its rest is cut at capacity/2, capacity/4, … down to a floor, whose pieces fill their
class's sequences without a gap, and the tail below the floor goes to its own class. Classes are filled independently of each other,
and every worker numbers its pieces by class alone; one small table of counts per worker and class makes the numbers global. The few
pieces of the last, unfilled sequence of each class (fewer than the sum of all j, a constant) are packed together, largest first.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathfold.llm.common import cut, ragged, ship, table, text_slices
from pathfold.llm.tokens import ENCODE_BYTES, encoder, vocabulary, with_end

CAPACITY, FLOOR, LAST_CLASS = 2048, 128, 128
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, class int, pid int, rank long"


def cut_lengths(counts: np.ndarray, capacity: int = CAPACITY, floor: int = FLOOR) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Document number, start and length of every piece, in document order."""
    sizes = [capacity]
    while sizes[-1] > floor:
        sizes.append(sizes[-1] // 2)
    times, rest = np.zeros((len(counts), len(sizes) + 1), np.int64), counts.astype(np.int64)
    lengths = np.zeros_like(times)
    for k, size in enumerate(sizes):
        times[:, k], rest = rest // size, rest % size
        lengths[:, k] = size
    times[:, -1], lengths[:, -1] = rest > 0, rest
    docs = np.repeat(np.arange(len(counts)), times.sum(axis=1))
    pieces = np.repeat(lengths.ravel(), times.ravel())
    before = np.cumsum(pieces) - pieces
    first = np.cumsum(counts) - counts
    return docs, before - first[docs], pieces


def classes(lengths: np.ndarray, capacity: int = CAPACITY, last: int = LAST_CLASS) -> np.ndarray:
    return np.minimum(capacity // np.maximum(lengths, 1), last).astype(np.int32)


def cut_pieces(docs: DataFrame, vocab: str, kind: str = "byte", end_id: int = 1, capacity: int = CAPACITY) -> DataFrame:
    """Tokenise where the texts are and emit one narrow row per piece; rank counts the pieces of a class within the task."""

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pid = TaskContext.get().partitionId()
        seen = np.zeros(LAST_CLASS + 1, np.int64)
        coder = encoder(vocab, kind)
        for batch, texts in text_slices(batches, limit=ENCODE_BYTES):
            ids, rows = with_end(*coder.encode(texts), end_id)
            counts = np.diff(rows)
            doc, start, length = cut_lengths(counts, capacity)
            at = (rows[:-1][doc] + start) * 4
            raw = memoryview(ids.astype("<u4").tobytes())
            crcs = np.fromiter((zlib.crc32(raw[a : a + 4 * n]) for a, n in zip(at.tolist(), length.tolist(), strict=True)), np.int64, len(doc))
            kinds = classes(length, capacity)
            order = np.argsort(kinds, kind="stable")
            per = np.bincount(kinds, minlength=len(seen))
            rank = np.empty(len(doc), np.int64)
            rank[order] = ragged(seen, per)
            seen += per
            keys = batch.column(batch.schema.get_field_index("doc_id"))
            yield pa.RecordBatch.from_arrays(
                [keys.take(pa.array(doc)), pa.array(start), pa.array(length), pa.array(crcs), pa.array(counts[doc]), pa.array(kinds), pa.array(np.full(len(doc), pid, np.int32)), pa.array(rank)],
                names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "class", "pid", "rank"],
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(pieces, PIECES)


def _largest_first(group: pd.DataFrame, capacity: int) -> pd.DataFrame:
    group = group.sort_values(["length", "class", "rank"], ascending=[False, True, True])
    room: list[int] = []
    seat, offset = [], []
    for n in group["length"]:
        k = next((i for i, r in enumerate(room) if r >= n), len(room))
        if k == len(room):
            room.append(capacity)
        seat.append(k)
        offset.append(capacity - room[k])
        room[k] -= n
    return group.assign(seat=np.array(seat, np.int64), offset=np.array(offset, np.int64))


def harmonic_pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Sequence and offset of every piece. `pieces` is read more than once: pass a written table.

    Empty input gives no row. Sequence ids are 0, 1, … without a gap; a sequence is padded to the capacity unless it ends at a power of two.
    """
    counts = pieces.groupBy("class", "pid").agg(F.count("*").alias("own"))
    counts = counts.withColumn("before", F.sum("own").over(Window.partitionBy("class").orderBy("pid")) - F.col("own"))
    totals = counts.groupBy("class").agg(F.sum("own").alias("n"))
    # one row per class, at most LAST_CLASS of them
    totals = totals.withColumn("full", F.floor(F.col("n") / F.col("class"))).withColumn("base", F.sum("full").over(Window.orderBy("class")) - F.col("full"))
    placed = pieces.join(counts.drop("own"), ["class", "pid"]).join(F.broadcast(totals), "class").withColumn("rank", F.col("rank") + F.col("before"))
    bin_no = F.floor(F.col("rank") / F.col("class"))
    fields = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]
    filled = placed.where(bin_no < F.col("full")).withColumn("sequence_id", (F.col("base") + bin_no).cast("long"))
    filled = filled.withColumn("offset", F.sum("length").over(Window.partitionBy("sequence_id").orderBy("rank")) - F.col("length")).select(*fields, "sequence_id", "offset")
    rest = placed.where(bin_no >= F.col("full")).select(*fields, "class", "rank")
    rest = rest.withColumn("group", F.lit(0)).groupBy("group").applyInPandas(lambda g: _largest_first(g.drop(columns="group"), capacity), "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, class int, rank long, seat long, offset long")
    after = totals.agg(F.coalesce(F.sum("full"), F.lit(0)).alias("after"))
    rest = rest.crossJoin(F.broadcast(after)).select(*fields, (F.col("seat") + F.col("after")).cast("long").alias("sequence_id"), "offset")
    return filled.unionByName(rest)


def pack_documents(docs: DataFrame, vocab: str, kind: str = "byte", end_id: int = 1, capacity: int = CAPACITY) -> DataFrame:
    """Pieces of all documents with their place: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Null text is empty (the end id alone); repeated rows are packed each; a null doc_id stays null.
    """
    pieces, _ = cut(cut_pieces(docs, vocab, kind, end_id, capacity), "pieces")
    return harmonic_pack(pieces, capacity)


def op8_harmonic_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json"))


def pack_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the pieces of all documents with their places; each copy of a document is packed for itself."""
    ship(spark)
    return pack_documents(docs, vocabulary("byte_bpe_50k.json"))
