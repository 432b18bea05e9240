"""Patched frame-of-reference files for token ids, and the operator that writes a corpus into them and reads it back.

A file holds the ids of consecutive documents as one stream cut into blocks of 1,024. Each block stores its minimum, and every id
less that minimum in `width` bits; the width is that of a chosen percentile of the block's values, and values that need more bits
are kept whole in the block's exception list. An index of block starts gives random access.

Layout, little-endian: magic, header, document ids (int64), null marks (uint8), token counts (uint32), block starts (uint64, one
more than blocks), blocks. A block: minimum (uint32), count (uint16), exceptions (uint16), width (uint8), packed bits, exception
positions (uint16), exception values (uint32).
"""

from __future__ import annotations

import os
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathfold.llm.common import cut, fresh_path, table, text_slices
from pathfold.llm.tokens import ENCODE_BYTES, encoder, vocabulary, with_end

MAGIC, BLOCK, PERCENTILE = b"PFOR1\0\0\0", 1024, 0.98
HEAD, BLOCK_HEAD = struct.Struct("<8sIQQQ"), struct.Struct("<IHHB")
SHARD_IDS = 4_000_000


def _bit_lengths(values: np.ndarray) -> np.ndarray:
    return np.frexp(values.astype(np.float64))[1]


def pack_bits(values: np.ndarray, width: int) -> np.ndarray:
    """Rows of uint32 values below 2**width to rows of packed bytes."""
    bits = np.unpackbits(np.ascontiguousarray(values, dtype="<u4").view(np.uint8).reshape(*values.shape, 4), axis=-1, bitorder="little")
    return np.packbits(bits[..., :width].reshape(values.shape[0], -1), axis=-1, bitorder="little")


def unpack_bits(packed: np.ndarray, width: int, count: int) -> np.ndarray:
    bits = np.unpackbits(packed, axis=-1, bitorder="little")[:, : width * count].reshape(len(packed), count, width)
    full = np.zeros((len(packed), count, 32), np.uint8)
    full[..., :width] = bits
    return np.packbits(full, axis=-1, bitorder="little").view("<u4").reshape(len(packed), count)


def encode_blocks(ids: np.ndarray, block: int = BLOCK, percentile: float = PERCENTILE) -> list[bytes]:
    out: list[bytes] = []
    step = 256 * block
    for at in range(0, len(ids), step):
        part = ids[at : at + step]
        whole = len(part) // block
        groups = [part[: whole * block].reshape(whole, block)] if whole else []
        if len(part) % block:
            groups.append(part[whole * block :].reshape(1, -1))
        for rows in groups:
            low = rows.min(axis=1)
            rest = (rows - low[:, None]).astype(np.uint32)
            need = _bit_lengths(rest)
            rank = min(rows.shape[1] - 1, int(np.ceil(percentile * rows.shape[1])) - 1)
            widths = np.partition(need, rank, axis=1)[:, rank]
            big = need > widths[:, None]
            made: list[bytes] = [b""] * len(rows)
            for width in np.unique(widths):
                at_width = np.flatnonzero(widths == width)
                packed = pack_bits(np.where(big[at_width], 0, rest[at_width]), int(width)) if width else np.zeros((len(at_width), 0), np.uint8)
                for k, i in enumerate(at_width):
                    spots = np.flatnonzero(big[i])
                    made[i] = BLOCK_HEAD.pack(int(low[i]), rows.shape[1], len(spots), int(width)) + packed[k].tobytes() + spots.astype("<u2").tobytes() + rest[i][spots].astype("<u4").tobytes()
            out += made
    return out


def decode_block(data: bytes | memoryview) -> np.ndarray:
    low, count, patches, width = BLOCK_HEAD.unpack_from(data)
    at = BLOCK_HEAD.size
    size = (width * count + 7) // 8
    values = unpack_bits(np.frombuffer(data, np.uint8, size, at).reshape(1, -1), width, count)[0].copy() if width else np.zeros(count, np.uint32)
    at += size
    spots = np.frombuffer(data, "<u2", patches, at)
    values[spots] = np.frombuffer(data, "<u4", patches, at + 2 * patches)
    return values + np.uint32(low)


def file_bytes(doc_ids: np.ndarray, nulls: np.ndarray, counts: np.ndarray, ids: np.ndarray) -> list[bytes]:
    blocks = encode_blocks(ids)
    starts = np.concatenate([[0], np.cumsum([len(b) for b in blocks])]).astype("<u8")
    return [HEAD.pack(MAGIC, BLOCK, len(doc_ids), len(ids), len(blocks)), doc_ids.astype("<i8").tobytes(), nulls.astype(np.uint8).tobytes(), counts.astype("<u4").tobytes(), starts.tobytes(), *blocks]


def read_header(source) -> dict:
    magic, block, docs, ids, blocks = HEAD.unpack(source.read(HEAD.size))
    if magic != MAGIC:
        raise ValueError("not a patched frame-of-reference file")
    return {
        "block": block, "n_ids": ids,
        "doc_ids": np.frombuffer(source.read(8 * docs), "<i8"), "nulls": np.frombuffer(source.read(docs), np.uint8).astype(bool), "counts": np.frombuffer(source.read(4 * docs), "<u4"),
        "starts": np.frombuffer(source.read(8 * (blocks + 1)), "<u8").astype(np.int64), "data_at": HEAD.size + 13 * docs + 8 * (blocks + 1),
    }


def read_range(uri: str, first: int, count: int) -> np.ndarray:
    """Ids [first, first + count) of a file: only the blocks that hold them are read, by the index of block starts."""
    store, path = fs.FileSystem.from_uri(uri)
    with store.open_input_file(path) as source:
        head = read_header(source)
        a, b = first // head["block"], (first + count + head["block"] - 1) // head["block"]
        source.seek(head["data_at"] + int(head["starts"][a]))
        data = memoryview(source.read(int(head["starts"][b] - head["starts"][a])))
    ids = [decode_block(data[int(head["starts"][k] - head["starts"][a]) :]) for k in range(a, b)]
    return np.concatenate([np.zeros(0, np.uint32), *ids])[first - a * head["block"] :][:count]


def decode_blocks(data: memoryview, starts: np.ndarray) -> np.ndarray:
    """All blocks of a file; those of one width and count are unpacked together."""
    heads = [BLOCK_HEAD.unpack_from(data, int(s)) for s in starts[:-1]]
    out = [np.zeros(0, np.uint32)] * len(heads)
    groups: dict[tuple[int, int], list[int]] = {}
    for k, (_, count, _, width) in enumerate(heads):
        groups.setdefault((width, count), []).append(k)
    for (width, count), ks in groups.items():
        size = (width * count + 7) // 8
        for at in range(0, len(ks), 256):
            some = ks[at : at + 256]
            rows = np.stack([np.frombuffer(data, np.uint8, size, int(starts[k]) + BLOCK_HEAD.size) for k in some])
            values = unpack_bits(rows, width, count) if width else np.zeros((len(some), count), np.uint32)
            for k, row in zip(some, values, strict=True):
                low, _, patches, _ = heads[k]
                end = int(starts[k]) + BLOCK_HEAD.size + size
                if patches:
                    row[np.frombuffer(data, "<u2", patches, end)] = np.frombuffer(data, "<u4", patches, end + 2 * patches)
                out[k] = row + np.uint32(low)
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def write_token_files(docs: DataFrame, path: str, vocab: str, kind: str = "word", end_id: int = 1, order_by: str = "doc_id") -> DataFrame:
    """Encode every text and write the ids in ascending doc_id order (null ids first, ties by text); returns one row per file.

    Null text counts as empty: the document is its end id alone. Texts move once, to be put in order; files appear under their
    final name only when complete, so a repeated task leaves no half-written file.
    """

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        pid, attempt, seq = task.partitionId(), task.taskAttemptId(), 0
        store, folder = fs.FileSystem.from_uri(path)
        store.create_dir(folder, recursive=True)
        held: list[tuple] = []
        size = 0

        def flush() -> pa.RecordBatch:
            nonlocal held, size, seq
            doc_ids, nulls, counts, ids = (np.concatenate([h[k] for h in held]) for k in range(4))
            name = f"ids-{pid:06d}-{seq:05d}.pfor"
            with store.open_output_stream(f"{folder}/.{name}.{attempt}", compression=None) as sink:
                for part in file_bytes(doc_ids, nulls, counts, ids):
                    sink.write(part)
            store.move(f"{folder}/.{name}.{attempt}", f"{folder}/{name}")
            row = pa.RecordBatch.from_pydict({"pid": [pid], "seq": [seq], "path": [f"{path}/{name}"], "n_docs": [len(doc_ids)], "n_ids": [len(ids)]}, schema=MANIFEST)
            held, size, seq = [], 0, seq + 1
            return row

        coder = encoder(vocab, kind)
        for batch, texts in text_slices(batches, limit=ENCODE_BYTES):
            ids, rows = with_end(*coder.encode(texts), end_id)
            keys = batch.column(batch.schema.get_field_index(order_by))
            held.append((pc.fill_null(keys, 0).to_numpy(zero_copy_only=False), pc.is_null(keys).to_numpy(zero_copy_only=False), np.diff(rows), ids))
            size += len(ids)
            if size >= SHARD_IDS:
                yield flush()
        if held:
            yield flush()

    ordered = docs.select(F.col(order_by).cast("long").alias(order_by), F.coalesce("text", F.lit("")).alias("text")).repartitionByRange(F.col(order_by).asc_nulls_first()).sortWithinPartitions(F.col(order_by).asc_nulls_first(), "text")
    return ordered.mapInArrow(write, "pid int, seq int, path string, n_docs long, n_ids long")


MANIFEST = pa.schema([("pid", pa.int32()), ("seq", pa.int32()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64())])
INDEX = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])


def with_bases(manifest: DataFrame) -> DataFrame:
    """Ids before each file. The running sum over partitions has one row per partition, that within a partition one per file."""
    parts = manifest.groupBy("pid").agg(F.sum("n_ids").alias("own"))
    parts = parts.withColumn("before", F.sum("own").over(Window.orderBy("pid")) - F.col("own")).drop("own")
    return manifest.join(parts, "pid").withColumn("base", F.col("before") + F.sum("n_ids").over(Window.partitionBy("pid").orderBy("seq")) - F.col("n_ids"))


def read_token_files(manifest: DataFrame) -> DataFrame:
    """Per document, from the files alone: doc_id, start (ids before it), n_tokens, ids_crc32. Empty manifest: no row."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for uri, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist(), strict=True):
                store, path = fs.FileSystem.from_uri(uri)
                with store.open_input_stream(path, compression=None) as source:
                    head = read_header(source)
                    ids = decode_blocks(memoryview(source.read()), head["starts"])
                counts = head["counts"].astype(np.int64)
                ends = np.cumsum(counts)
                raw, at = memoryview(ids.astype("<u4").tobytes()), np.concatenate([[0], ends]) * 4
                crcs = [zlib.crc32(raw[at[i] : at[i + 1]]) for i in range(len(counts))]
                yield pa.RecordBatch.from_arrays([pa.array(head["doc_ids"], mask=head["nulls"]), pa.array(base + ends - counts), pa.array(counts), pa.array(crcs, pa.int64())], schema=INDEX)

    based, _ = cut(with_bases(manifest), "token-manifest")
    files = based.count()
    return based.select("path", "base").repartition(max(1, min(files, 20_000))).mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest, _ = cut(write_token_files(table(spark, sf_dir, "documents"), os.path.join(fresh_path(spark, "token-files")), vocabulary("word_bpe_49k.json")), "token-parts")
    return read_token_files(manifest)
