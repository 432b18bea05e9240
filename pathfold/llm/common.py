"""Shared plumbing of the corpus operators: scans, scratch tables on the cluster's shared folder, and Arrow text slices."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.runtime import cut, drop_path, fresh_path, load, ship  # noqa: F401

SLICE_BYTES, TRIM_BYTES = 3 << 20, 24 << 20
_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)


table = load


def crc_bucket(column: str, modulus: int):
    """crc32 of the id's decimal text, modulo; a null id counts as the text 'null'."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("null"))) % modulus


def text_of(batch: pa.RecordBatch, column: str = "text") -> pa.Array:
    """The column as large strings with nulls as empty text, in one plain array."""
    got = batch.column(batch.schema.get_field_index(column))
    return pc.fill_null(got.cast(pa.large_string()), "")


def slices(texts: pa.Array, limit: int = SLICE_BYTES, rows: int | None = None) -> Iterator[tuple[int, int]]:
    """Row ranges [a, b) of about `limit` bytes and at most `rows` rows; a longer row stands alone, nothing is cut."""
    if not len(texts):
        return
    ends = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    a, base = 0, 0
    while a < len(ends):
        b = min(max(a + 1, int(np.searchsorted(ends, base + limit, side="right"))), a + (rows or len(ends)))
        yield a, b
        a, base = b, int(ends[b - 1])


def trim() -> None:
    """Hand freed memory back to the system, so that a worker's size follows what it holds and not what it once held."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def text_slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES, rows: int | None = None) -> Iterator[tuple[pa.RecordBatch, pa.Array]]:
    """Rows of about `limit` bytes of text at a time, with the texts as large strings; only one such slice is copied at once."""
    handled = 0
    for batch in batches:
        raw = batch.column(batch.schema.get_field_index(column))
        for a, b in slices(raw, limit, rows):
            # taking the rows gives offsets that start at 0: lower-casing kernels misread a cast slice whose offsets do not
            own = raw.slice(a, b - a).take(pa.array(np.arange(b - a))).cast(pa.large_string())
            handled += own.nbytes
            yield batch.slice(a, b - a), pc.fill_null(own, "")
            del own
            if handled >= TRIM_BYTES:
                trim()
                handled = 0
    trim()


def list_bounds(lists: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Flat values of a list array and its row bounds from 0, whatever the slice offset."""
    flat = lists.flatten()
    bounds = np.concatenate([[0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))]).astype(np.int64)
    return flat, bounds


def encode_words(words: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Integer code of each word and the distinct words."""
    if not len(words):
        return np.zeros(0, np.int64), words
    coded = words.dictionary_encode()
    return coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary


def code_points(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All code points of the words end to end, and each word's bounds."""
    joined = "".join(words.to_pylist())
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    return points, np.concatenate([[0], np.cumsum(pc.utf8_length(words).to_numpy(zero_copy_only=False))]).astype(np.int64)


def segment_sum(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of each [bounds[i], bounds[i+1]) run; 0 for an empty run."""
    total = np.concatenate([np.zeros((1, *values.shape[1:]), np.float64), np.cumsum(values, axis=0, dtype=np.float64)])
    return total[bounds[1:]] - total[bounds[:-1]]


def segment_max(values: np.ndarray, bounds: np.ndarray, empty: float) -> np.ndarray:
    out = np.full(len(bounds) - 1, empty, np.float64)
    full = bounds[1:] > bounds[:-1]
    if full.any():
        out[full] = np.maximum.reduceat(values, bounds[:-1][full])
    return out


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Positions start, start+1, … of every run, end to end."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total, dtype=np.int64) + np.repeat(starts - (ends - lengths), lengths)


def bounded_sample(labelled: DataFrame, strata: str, per_class: int) -> DataFrame:
    """At most about per_class rows of each class, chosen by a hash of doc_id; only the counts are computed before, so no text moves."""
    counts = {r[0]: r[1] for r in labelled.groupBy(strata).count().collect()}
    keep = F.lit(False)
    slot = F.pmod(F.xxhash64("doc_id", F.lit(77)), F.lit(1_000_000))
    for value, n in counts.items():
        keep = keep | ((F.col(strata) == F.lit(value)) & (slot < F.lit(int(1_000_000 * min(1.0, per_class / max(n, 1))) if n > per_class else 1_000_000)))
    return labelled.where(keep)
