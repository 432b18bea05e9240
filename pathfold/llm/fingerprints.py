"""Fingerprints of documents by content-defined chunks.

A gear hash over the last 32 bytes proposes boundaries; below the normal size a boundary needs more zero bits than above it, so sizes
gather round the normal one, between a minimum and a maximum. The fingerprint is the set of chunk digests with chunk lengths; an
insertion moves only the chunks it touches. Likeness is containment: the length of own chunks that the other set has, over own length.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathfold.llm.common import table, text_slices

SMALLEST, NORMAL, LARGEST, HARD, EASY = 32, 64, 256, np.uint32(0xFE000000), np.uint32(0xF8000000)
GEAR = np.random.default_rng(9).integers(0, 1 << 32, 256, dtype=np.uint32)
SCAN, RANGE_BYTES, MOST_RANGES, SAMPLED = 1 << 20, 32 << 20, 50_000, 16


def gear_hashes(data: np.ndarray) -> np.ndarray:
    """Sum of gear[b] << age over the last 32 bytes, for all places at once, by doubling the window five times."""
    h = GEAR[data]
    for k in range(5):
        width = 1 << k
        h[width:] = h[width:] + (h[:-width] << np.uint32(width))
    return h


def candidates(data: bytes) -> tuple[list[int], list[int]]:
    """Places whose hash meets the easy mask, and those of them that meet the hard one; long texts are hashed a stretch at a time."""
    raw, easy, hard = np.frombuffer(data, np.uint8), [], []
    for at in range(0, len(raw), SCAN):
        before = min(at, SMALLEST - 1)  # the window's bytes ahead of the stretch
        h = gear_hashes(raw[at - before : at + SCAN])[before:]
        spots = np.flatnonzero((h & EASY) == 0)
        hard += (spots[(h[spots] & HARD) == 0] + at).tolist()
        easy += (spots + at).tolist()
    return easy, hard


def chunk_ends(data: bytes) -> list[int]:
    """Ends of the chunks of one text. No boundary is tested within 32 bytes of a chunk's start, so each depends on that chunk alone."""
    size = len(data)
    if size <= SMALLEST:
        return [size] if size else []
    easy, hard = candidates(data)
    ends, start = [], 0
    while size - start > SMALLEST:
        low, mid, high = start + SMALLEST, start + NORMAL, min(start + LARGEST, size)
        k = bisect_left(hard, low)
        if k < len(hard) and hard[k] < mid:
            end = hard[k] + 1
        else:
            k = bisect_left(easy, mid)
            end = easy[k] + 1 if k < len(easy) and easy[k] < high else high
        end = min(end, size)
        ends.append(end)
        start = end
    if start < size:
        ends.append(size)
    return ends


def digests(data: bytes) -> dict[int, int]:
    """Digest to length in bytes, each distinct chunk once."""
    out, start = {}, 0
    for end in chunk_ends(data):
        out[xxhash.xxh64_intdigest(data[start:end])] = end - start
        start = end
    return out


def written(chunks: dict[int, int]) -> str:
    return " ".join([f"{d:016x}{chunks[d]:02x}" for d in sorted(chunks)])


def likeness(own: dict[int, int], other: dict[int, int]) -> float:
    """Containment by length; two empty fingerprints are alike (1), an empty and a full one are not (0)."""
    total = sum(own.values())
    return sum(own[d] for d in own.keys() & other.keys()) / total if total else float(not other)


def edited(text: str, following: str) -> str:
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


RESULT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
FLUSH_BYTES = 2 << 20


def _result(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [{"long": pa.int64(), "string": pa.string(), "double": pa.float64()}[k.split()[1]] for k in RESULT.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=[k.split()[0] for k in RESULT.split(", ")])


def _stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One range of ids in descending order, then its guest: the document that follows the range. Holds two documents and one batch.

    A lone range has no guest; its first document follows its last.
    """
    held: list[tuple] = []
    size, first, now, closed = 0, None, None, False

    def compare(following: tuple) -> None:
        nonlocal size
        key, text, own = now
        changed = edited(text, following[1]).encode("utf-8", "surrogatepass")
        new = digests(changed)
        held.append((key, len(text), hashlib.sha256(changed).hexdigest(), written(own), written(new), likeness(own, new), likeness(own, following[2])))
        size += 18 * (len(own) + len(new)) + 200

    for batch, texts in text_slices(batches):
        for key, guest, text in zip(batch.column(1).to_pylist(), batch.column(0).to_pylist(), texts.to_pylist(), strict=True):
            if closed:
                break  # further rows of the guest's id
            here = (key, text, digests(text.encode("utf-8", "surrogatepass")))
            first = first or here
            if now is not None:
                compare(here)
            now, closed = here, guest
            if size >= FLUSH_BYTES:
                yield _result(held)
                held, size = [], 0
    if now is not None and not closed:
        compare(first)
    if held:
        yield _result(held)


def range_heads(docs: DataFrame) -> list[int]:
    """Largest ids of about equal ranges of text, descending; every one is the id of a document.

    Found from a sample of ids and text sizes by a hash of the id: at most about SAMPLED rows a range and MOST_RANGES ranges, whatever the input.
    """
    rows, size, top = docs.agg(F.count("*"), F.sum(F.octet_length("text")), F.max("doc_id")).first()
    if top is None:
        return []
    wanted = max((size or 0) // RANGE_BYTES + 1, 2 * int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    wanted = min(wanted, rows // 8 + 1, MOST_RANGES)
    if wanted == 1:
        return [top]
    share = min(1.0, SAMPLED * wanted / rows)
    picked = docs.where(F.col("doc_id").isNotNull() & (F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(1 << 30)) < int(share * (1 << 30)) + 1))
    found = picked.select("doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 64).cast("long").alias("size")).toPandas().sort_values("doc_id", ascending=False)
    filled = found["size"].cumsum().to_numpy()
    cuts = np.searchsorted(filled, filled[-1] * np.arange(1, wanted) / wanted) if len(filled) else []
    return sorted({top, *found["doc_id"].to_numpy()[cuts].tolist()}, reverse=True)


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text, of its edited text, and their likeness.

    Null text is empty; a null doc_id comes after the smallest; rows of one doc_id are in order of text; a table of one document is
    followed by itself; an empty table gives no row; other columns are ignored. Ranges of ids hold about equal amounts of text, and the
    first document of each range is also sent to the range before it, so texts move once and no range needs another.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    heads = range_heads(docs)
    spark, n = docs.sparkSession, max(1, len(heads))
    rising = np.array(heads[::-1], np.int64)

    @F.pandas_udf("int")
    def range_of(ids: pd.Series) -> pd.Series:
        known = ids.notna().to_numpy()
        out = np.full(len(ids), n - 1)
        out[known] = n - 1 - np.searchsorted(rising, ids[known].to_numpy().astype(np.int64))
        return pd.Series(out)

    dealt = docs.select("doc_id", "text", range_of("doc_id").alias("range") if n > 1 else F.lit(0).alias("range")).withColumn("guest", F.lit(False))
    if n > 1:
        before = spark.createDataFrame([(h, (i - 1) % n) for i, h in enumerate(heads)], "head long, range int")
        guests = docs.join(F.broadcast(before), docs["doc_id"] == before["head"]).select("doc_id", "text", "range", F.lit(True).alias("guest"))
        dealt = dealt.unionByName(guests)
    ordered = dealt.repartitionById(n, "range").sortWithinPartitions("guest", F.desc_nulls_last("doc_id"), F.coalesce("text", F.lit("")))
    return ordered.select("guest", "doc_id", "text").mapInArrow(_stream, RESULT)


def op9_chunk_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_documents(table(spark, sf_dir, "documents"))
