"""Tokenisation, token files, packing and fingerprints against plain reference computations."""

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pathfold.llm import fingerprints, frames, packing
from pathfold.llm.tokens import Encoder, vocabulary

SIGNS = ["a", "B", "é", " ", "  ", "\n", "\t", "'s", "1", "́", " ", "<|endoftext|>", "Σ", "!!", "漢", "😀", "İ", "\x85", "\x1c", "\0", "ß", "the", "Word"]


@pytest.mark.parametrize(("name", "kind"), [("word_bpe_49k.json", "word"), ("byte_bpe_50k.json", "byte")])
def test_ids_equal_the_library(name, kind):
    rnd = random.Random(5)
    rows = ["".join(rnd.choice(SIGNS) for _ in range(rnd.randint(0, 14))) for _ in range(4000)] + ["word " * 5000]
    coder = Encoder(vocabulary(name), kind)
    ids, at = coder.encode(pa.array(rows, pa.large_string()))
    for i, text in enumerate(rows):
        assert ids[at[i] : at[i + 1]].tolist() == coder.model.encode(text, add_special_tokens=False).ids, repr(text)


@pytest.mark.parametrize(("name", "kind"), [("word_bpe_49k.json", "word"), ("byte_bpe_50k.json", "byte")])
def test_ids_after_an_apostrophe_equal_the_library(name, kind):
    ends = ["s", "t", "re", "ve", "m", "ll", "d", "Reilly", "Malley", "Dell", "Étoile", "7", "!S", ""]
    rows = [f"{word}'{shown}" for word in ("IT", "don", "O", "É", "x1", "a b", "") for end in ends for shown in (end, end.upper(), end.title())]
    rows += ["IT'S O'Reilly's, DON'T! WE'RE 'RE''S'Dx", "L'Émile D'ÉTÉ'S"]
    coder = Encoder(vocabulary(name), kind)
    ids, at = coder.encode(pa.array(rows, pa.large_string()))
    for i, text in enumerate(rows):
        assert ids[at[i] : at[i + 1]].tolist() == coder.model.encode(text, add_special_tokens=False).ids, repr(text)


def test_blocks_round_trip(tmp_path):
    rng = np.random.default_rng(1)
    for n in (0, 1, 5, 1024, 1025, 70_000):
        values = (rng.zipf(1.3, n) % (1 << 32)).astype(np.uint32)
        made = frames.encode_blocks(values)
        starts = np.concatenate([[0], np.cumsum([len(b) for b in made])]).astype(np.int64)
        assert (frames.decode_blocks(memoryview(b"".join(made)), starts) == values).all()
    path = tmp_path / "x.pfor"
    path.write_bytes(b"".join(frames.file_bytes(np.array([7]), np.array([False]), np.array([70_000]), values)))
    assert (frames.read_range(f"file://{path}", 3000, 500) == values[3000:3500]).all()


def documents(spark):
    rows = [(5, "five words are in here", "x"), (2, None, "x"), (9, "", "x"), (1, "long " * 9000, "y"), (5, "five again", "y"), (None, "no id", "y"), (3, "tail\nend ", "z")]
    return spark.createDataFrame(rows, "doc_id long, text string, start string").repartition(3), rows


def reference(name, text):
    coder = Encoder(vocabulary(name), "byte").model
    return np.array(coder.encode(text or "", add_special_tokens=False).ids + [1], "<u4")


def test_token_files(spark, tmp_path):
    docs, rows = documents(spark)
    from pathfold.runtime import cut

    manifest, _ = cut(frames.write_token_files(docs, f"file://{tmp_path}/ids", vocabulary("word_bpe_49k.json")))
    found = sorted(frames.read_token_files(manifest).collect(), key=lambda r: r.start)
    ordered = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    assert [r.doc_id for r in found] == [r[0] for r in ordered]
    at = 0
    for r, (_, text, _) in zip(found, ordered, strict=True):
        ids = reference("word_bpe_49k.json", text)
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    nothing, _ = cut(frames.write_token_files(docs.where("false"), f"file://{tmp_path}/none", vocabulary("word_bpe_49k.json")))
    assert frames.read_token_files(nothing).count() == 0


def test_packing(spark):
    docs, rows = documents(spark)
    found = packing.pack_documents(docs, vocabulary("byte_bpe_50k.json")).toPandas()
    total = sum(len(reference("byte_bpe_50k.json", t)) for _, t, _ in rows)
    assert found["length"].sum() == total
    for r in found[found["doc_id"] == 1].itertuples():
        ids = reference("byte_bpe_50k.json", rows[3][1])
        assert zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 and r.doc_tokens == len(ids)
    for _, s in found.sort_values("offset").groupby("sequence_id"):
        assert (s["length"].cumsum() - s["length"] == s["offset"]).all() and s["length"].sum() <= packing.CAPACITY
    assert sorted(found["sequence_id"].unique()) == list(range(found["sequence_id"].nunique()))
    assert packing.pack_documents(docs.where("false"), vocabulary("byte_bpe_50k.json")).count() == 0


def test_cut_lengths_cover_every_id():
    counts = np.array([1, 127, 128, 2048, 2049, 9999])
    doc, start, length = packing.cut_lengths(counts)
    for k, n in enumerate(counts):
        own = doc == k
        assert length[own].sum() == n and (start[own] == np.cumsum(length[own]) - length[own]).all()


def test_chunks():
    rng = np.random.default_rng(0)
    data = rng.integers(97, 123, 50_000, dtype=np.uint8).tobytes()
    ends = fingerprints.chunk_ends(data)
    sizes = np.diff([0, *ends])
    assert ends[-1] == len(data) and sizes.max() <= fingerprints.LARGEST and 50 < sizes.mean() < 110
    own, moved = fingerprints.digests(data), fingerprints.digests(data[:20_000] + b"inserted" + data[20_000:])
    assert fingerprints.likeness(own, moved) > 0.98
    assert fingerprints.likeness({}, {}) == 1 and fingerprints.likeness({}, own) == 0 == fingerprints.likeness(own, {})


def test_fingerprint_frame(spark):
    docs, rows = documents(spark)
    found = fingerprints.fingerprint_documents(docs).collect()
    ordered = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0), r[1] or ""))
    got = sorted(found, key=lambda r: (r.doc_id is None, -(r.doc_id or 0), r.n_chars))
    assert len(found) == len(rows)
    wanted = set()
    for i, (doc, text, _) in enumerate(ordered):
        new = fingerprints.edited(text or "", ordered[(i + 1) % len(ordered)][1] or "")
        wanted.add((doc, len(text or ""), hashlib.sha256(new.encode()).hexdigest()))
    assert {(r.doc_id, r.n_chars, r.edited_sha256) for r in got} == wanted
    assert fingerprints.fingerprint_documents(docs.where("false")).count() == 0
    assert fingerprints.fingerprint_documents(docs.where("doc_id = 3")).first().near_next == 1.0


def plain_chunks(data):
    """Boundaries from a plain rolling sum, place by place, of the last 32 bytes."""
    h = [sum(int(fingerprints.GEAR[data[i - age]]) << age for age in range(min(32, i + 1))) & 0xFFFFFFFF for i in range(len(data))]
    out, start = [], 0
    while start < len(data):
        end = None
        for i in range(start + 32, min(start + 256, len(data))):
            zeros = 7 if i < start + 64 else 5
            if h[i] >> (32 - zeros) == 0:
                end = i + 1
                break
        end = len(data) if len(data) - start <= 32 else end or min(start + 256, len(data))
        out.append(data[start:end])
        start = end
    return out


def plain_likeness(own, other):
    total = sum(len(c) for c in set(own))
    return sum(len(c) for c in set(own) & set(other)) / total if total else float(not other)


def test_chunks_equal_the_plain_form(monkeypatch):
    rng = np.random.default_rng(3)
    for n in (0, 1, 31, 32, 33, 64, 65, 256, 257, 300, 5000):
        data = rng.integers(97, 123, n, dtype=np.uint8).tobytes()
        for scan in (1 << 20, 100, 40):  # stretches do not change the places
            monkeypatch.setattr(fingerprints, "SCAN", scan)
            assert fingerprints.chunk_ends(data) == np.cumsum([len(c) for c in plain_chunks(data)]).astype(int).tolist()


def test_fingerprints_equal_brute_force(spark):
    import xxhash

    rnd = random.Random(8)
    words = ["ab", "cde", "é", "漢字", "long-word", "\n"]
    rows = [(k, " ".join(rnd.choice(words) for _ in range(rnd.randint(0, 150)))) for k in range(0, 600, 3)] + [(None, "no id " * 30), (6, None), (6, "again " * 40), (9, "")]
    rows += [(1000 + k, "the same words in every copy " * 9) for k in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("guest", F.lit("clash")).withColumn("range", F.lit("clash")).repartition(7)
    found = sorted((r.doc_id or -1, r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint, r.near_edited, r.near_next) for r in fingerprints.fingerprint_documents(docs).collect())
    ordered = sorted(((k, t or "") for k, t in rows), key=lambda r: (r[0] is None, -(r[0] or 0), r[1]))
    print_of = lambda chunks: " ".join(sorted(f"{xxhash.xxh64_hexdigest(c)}{len(c):02x}" for c in set(chunks)))
    wanted = []
    for i, (key, text) in enumerate(ordered):
        following = ordered[(i + 1) % len(ordered)][1]
        half = len(text) // 2
        changed = (text[: len(text) - half] + following[:half]).encode()
        a, b, c = plain_chunks(text.encode()), plain_chunks(changed), plain_chunks(following.encode())
        wanted.append((key or -1, len(text), hashlib.sha256(changed).hexdigest(), print_of(a), print_of(b), plain_likeness(a, b), plain_likeness(a, c)))
    assert len(fingerprints.range_heads(docs)) > 5
    assert found == sorted(wanted)


def test_slices_keep_texts_intact():
    import pyarrow.compute as pc

    from pathfold.llm.common import text_slices

    rows = ["É" * k + " Wörter" for k in range(200)] + [None, ""]
    batch = pa.RecordBatch.from_pydict({"text": pa.array(rows, pa.string())}).slice(3)
    lowered = [x for _, t in text_slices(iter([batch]), limit=500) for x in pc.utf8_lower(t).to_pylist()]
    assert lowered == [(x or "").lower() for x in rows[3:]]
