"""Language identification by averaged, hashed subword embeddings and a linear softmax, trained by stochastic gradient descent.

A text's vector is the mean embedding of the hashed 1- to 4-grams of its words; the logits are linear in it. For scoring, embeddings
and softmax weights collapse into one table of logits per hash bucket, so each distinct word of a slice is scored once and a text is
a weighted mean over its words. The confidence is the softmax at a temperature fitted on held-back training texts; a text is rejected
below a confidence that all but one in a thousand rightly recognised held-back texts exceed, and if it has no letter.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathfold.llm.common import bounded_sample, code_points, crc_bucket, encode_words, list_bounds, ragged, segment_sum, ship, table, text_slices, trim

BUCKETS, DIM, GRAMS, SAMPLE_PER_LANGUAGE, UNKNOWN, CHUNK = 1 << 16, 16, 4, 250, "und", 5_000


@cache
def letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)


def word_grams(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hash buckets of all n-grams of the distinct words, and each word's bounds among them. Non-letters and ends count as one mark."""
    points, bounds = code_points(words)
    n_words = len(bounds) - 1
    padded = np.zeros(len(points) + n_words + 1, np.uint32)
    place = np.arange(len(points)) + np.repeat(np.arange(1, n_words + 1), np.diff(bounds))
    padded[place] = np.where(letters()[points], points, 0)
    owner = np.zeros(len(padded), np.int64)
    owner[place] = np.repeat(np.arange(n_words), np.diff(bounds))
    owner[bounds[1:] + np.arange(1, n_words + 1)] = np.arange(n_words)
    mark = padded == 0
    hashes, owners = [], []
    with np.errstate(over="ignore"):
        for n in range(1, GRAMS + 1):
            count = len(padded) - n + 1
            if count <= 0:
                break
            ok = np.ones(count, bool) if n > 1 else ~mark[:count]
            for k in range(1, n - 1):
                ok &= ~mark[k : k + count]
            if n == 2:
                ok &= ~(mark[:-1] & mark[1:])
            h = np.full(count, n, np.uint32)
            for k in range(n):
                h = (h ^ padded[k : k + count]) * np.uint32(0x9E3779B1)
                h ^= h >> np.uint32(15)
            spots = np.flatnonzero(ok)
            hashes.append((h[spots] % BUCKETS).astype(np.int64))
            # an opening mark belongs to the word after it
            inside = np.where(mark[spots], owner[np.minimum(spots + 1, len(owner) - 1)], owner[spots])
            owners.append(inside)
    if not n_words or not hashes:
        return np.zeros(0, np.int64), np.zeros(n_words + 1, np.int64)
    owners, hashes = np.concatenate(owners), np.concatenate(hashes)
    order = np.argsort(owners, kind="stable")
    return hashes[order], np.searchsorted(owners[order], np.arange(n_words + 1))


@dataclass
class LanguageModel:
    languages: list[str]
    logits: np.ndarray  # per bucket, collapsed
    bias: np.ndarray
    temperature: float
    floor: float

    def scores(self, texts: pa.Array) -> np.ndarray:
        """Softmax per text; without any letter all are equal."""
        flat, bounds = list_bounds(pc.ascii_split_whitespace(pc.utf8_lower(texts)))
        codes, words = encode_words(flat)
        each, count = np.zeros((len(words), self.logits.shape[1])), np.zeros(len(words))
        for a in range(0, len(words), CHUNK):
            grams, at = word_grams(words.slice(a, CHUNK))
            each[a : a + CHUNK], count[a : a + CHUNK] = segment_sum(self.logits[grams], at), np.diff(at)
        total = segment_sum(each[codes], bounds) if len(codes) else np.zeros((len(texts), len(self.languages)))
        n = segment_sum(count[codes], bounds) if len(codes) else np.zeros(len(texts))
        z = (total / np.maximum(n, 1)[:, None] + self.bias) / self.temperature
        z[n == 0] = 0
        return softmax(z)


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def _segments(texts: list[str], seed: int) -> list[tuple[int, str]]:
    """Every training text whole, and random runs of 2 to 60 of its words, so that short texts are learned too."""
    rng = np.random.default_rng(seed)
    out = []
    for i, text in enumerate(texts):
        out.append((i, text))
        words = text.split()
        for size in (2, 5, 15, 60):
            if len(words) > size:
                at = int(rng.integers(0, len(words) - size))
                out.append((i, " ".join(words[at : at + size])))
    return out


def fit_languages(texts: list[str], labels: list[str], epochs: int = 12, rate: float = 8.0, seed: int = 3) -> LanguageModel:
    """Plain SGD over mini-batches. An empty sample gives a model that knows no language and rejects all."""
    names = sorted(set(labels))
    if not names:
        return LanguageModel([], np.zeros((BUCKETS, 1)), np.zeros(1), 1.0, 1.1)
    rng = np.random.default_rng(seed)
    held = rng.random(len(texts)) < 0.2
    if held.all() or len(set(np.array(labels)[~held])) < len(names):
        held[:] = False
    segments = _segments(texts, seed)
    y_all = np.array([names.index(labels[i]) for i, _ in segments])
    flat, bounds = list_bounds(pc.ascii_split_whitespace(pc.utf8_lower(pa.array([t for _, t in segments], pa.large_string()))))
    codes, words = encode_words(flat)
    del flat
    parts = [word_grams(words.slice(a, CHUNK)) for a in range(0, len(words), CHUNK)]
    grams = np.concatenate([np.zeros(0, np.int64), *(g for g, _ in parts)])
    at = np.concatenate([[0], np.cumsum(np.concatenate([np.zeros(0, np.int64), *(np.diff(b) for _, b in parts)]))])
    del parts
    trim()  # what the steps of the fit free would stay with the driver until its end
    rows = []
    for k in range(len(segments)):
        own = codes[bounds[k] : bounds[k + 1]]
        ids, n = np.unique(grams[ragged(at[own], at[own + 1] - at[own])], return_counts=True)
        rows.append((ids, n / max(n.sum(), 1)))
    del grams, at, codes, words
    trim()
    emb = rng.normal(0, 0.1, (BUCKETS, DIM))
    out, bias = np.zeros((DIM, len(names))), np.zeros(len(names))
    out += rng.normal(0, 0.1, out.shape)
    train = [k for k in range(len(segments)) if len(rows[k][0]) and not held[segments[k][0]]]
    for epoch in range(epochs):
        step = rate * (1 - epoch / epochs)
        for block in np.array_split(rng.permutation(train), max(1, len(train) // 32)):
            if not len(block):
                continue
            ids = np.concatenate([rows[k][0] for k in block])
            w = np.concatenate([rows[k][1] for k in block])
            ends = np.cumsum([0, *[len(rows[k][0]) for k in block]])
            v = segment_sum(emb[ids] * w[:, None], ends)
            p = softmax(v @ out + bias)
            p[np.arange(len(block)), y_all[block]] -= 1
            p /= len(block)
            back = np.repeat(p @ out.T, np.diff(ends), axis=0) * w[:, None]
            out -= step * 0.1 * v.T @ p
            bias -= step * 0.02 * p.sum(axis=0)
            np.add.at(emb, ids, -step * back)
    model = LanguageModel(names, (emb @ out).astype(np.float32), bias, 1.0, 0.0)
    pool = [k for k in range(len(segments)) if (held[segments[k][0]] or not held.any()) and len(rows[k][0])]
    if pool:
        z = np.log(np.maximum(model.scores(pa.array([segments[k][1] for k in pool], pa.large_string())), 1e-12))
        y = y_all[pool]
        losses = {t: -np.log(np.maximum(softmax(z / t)[np.arange(len(y)), y], 1e-12)).mean() for t in np.geomspace(0.05, 5, 60)}
        model.temperature = float(min(losses, key=losses.get))
        p = softmax(z / model.temperature)
        right = p.max(axis=1)[p.argmax(axis=1) == y]
        model.floor = float(min(0.5, np.quantile(right, 0.001))) if len(right) else 0.0
    return model


def train_on(docs: DataFrame, keep, per_language: int = SAMPLE_PER_LANGUAGE) -> LanguageModel:
    """Fit on about per_language rows of each language, taken by a hash of doc_id among the rows that `keep` admits."""
    labelled = docs.where(keep & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "text", "lang")
    rows = sorted(bounded_sample(labelled, "lang", per_language).collect(), key=lambda r: (r.doc_id is None, r.doc_id, r.text))
    model = fit_languages([r.text for r in rows], [r.lang for r in rows])
    trim()
    return model


def predict(docs: DataFrame, model: LanguageModel, extra: list[str] | None = None, names: tuple[str, str, str] = ("lang_pred", "score", "accepted")) -> DataFrame:
    """Language, score and acceptance of every text, under the given names, beside doc_id and the columns `extra`. Null text or no letter: `und`, 0, rejected."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    extra = extra or []
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select("doc_id", *extra).schema] + [f"`{n}` {t}" for n, t in zip(names, ("string", "double", "boolean"), strict=True)])

    def run(batches):
        model = shared.value
        known = np.array([*model.languages, UNKNOWN], dtype=object)
        for batch, texts in text_slices(batches):
            lettered = pc.match_substring_regex(texts, r"\p{L}").to_numpy(zero_copy_only=False)
            p = model.scores(texts) if model.languages else np.zeros((len(texts), 1))
            best = np.where(lettered & bool(model.languages), p.argmax(axis=1), len(model.languages))
            score = np.where(lettered, p.max(axis=1), 0.0)
            kept = [batch.column(batch.schema.get_field_index(c)) for c in ["doc_id", *extra]]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(known[best], pa.string()), pa.array(score), pa.array((best < len(model.languages)) & (score >= model.floor))], names=["doc_id", *extra, *names])

    needed = list(dict.fromkeys(["doc_id", "text", *extra]))
    return docs.select(*needed).mapInArrow(run, schema)


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").withColumn("doc_id", F.col("doc_id").cast("long"))
    model = train_on(docs, crc_bucket("doc_id", 5) != 0)
    return predict(docs, model).select("doc_id", (crc_bucket("doc_id", 5) == 0).alias("held_out"), "lang_pred", "score")


def keep_recognised(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: rejected documents go. The model learns from the whole documents table of sf_dir, by the same rule as op2."""
    model = train_on(table(spark, sf_dir, "documents"), crc_bucket("doc_id", 5) != 0)
    others = [c for c in docs.columns if c != "doc_id"]
    return predict(docs, model, others, ("_lang", "_lang_score", "_lang_accepted")).where("_lang_accepted").select(*docs.columns)
