"""Quality by a generalised additive model with pairwise interactions.

Each feature of a whole text is binned; cyclic boosting of shallow trees learns one table of log-odds per feature, then one per chosen
pair of features on coarser bins. Scoring is a sum of table entries. Pairs are those whose best tree explains most of what the single
features leave over.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathfold.llm.common import bounded_sample, crc_bucket, encode_words, list_bounds, segment_sum, ship, table, text_slices

FEATURES = ["log_bytes", "upper", "digits", "symbols", "bars", "exclamations", "marks", "non_ascii", "word_length", "long_words", "distinct_words", "lines_per_word", "repeated_lines", "shouted_words", "symbol_words", "short_words"]
BINS, COARSE, SAMPLE_PER_CLASS, THRESHOLD = 32, 8, 20_000, 0.7
_CLASS = np.zeros(256, np.int64)  # 0: lower-case letters, white space and the rest
_CLASS[65:91] = 1
_CLASS[48:58] = 2
_CLASS[[ord(c) for c in "#$%&*@^~+=<>\\_{}[]"]] = 3
_CLASS[ord("|")] = 4
_CLASS[ord("!")] = 5
_CLASS[[ord(c) for c in ".,;:?\"'()-/"]] = 6
_CLASS[128:] = 7
_CLASS[[9, 10, 11, 12, 13, 32]] = 8


def features(texts: pa.Array) -> np.ndarray:
    """One row per text; an empty text has zeros throughout."""
    n = len(texts)
    texts = pa.concat_arrays([texts])
    sizes = pc.binary_length(texts).to_numpy(zero_copy_only=False).astype(np.int64)
    ends = np.concatenate([[0], np.cumsum(sizes)])
    data = np.frombuffer("".join(texts.to_pylist()).encode("utf-8", "surrogatepass"), np.uint8)
    kinds = _CLASS[data]
    per = np.zeros((n, 9))
    for k in range(1, 9):
        hits = np.flatnonzero(kinds == k)
        per[:, k] = np.diff(np.searchsorted(hits, ends))
    solid = np.maximum(sizes - per[:, 8], 1)
    flat, bounds = list_bounds(pc.ascii_split_whitespace(texts))
    codes, words = encode_words(flat)
    filled = pc.binary_length(words).to_numpy(zero_copy_only=False) if len(words) else np.zeros(0)
    signs = pc.utf8_length(words).to_numpy(zero_copy_only=False).astype(float) if len(words) else np.zeros(0)
    upper = pc.match_substring_regex(words, r"^[^a-z]*[A-Z][^a-z]*[A-Z][^a-z]*$").to_numpy(zero_copy_only=False) if len(words) else np.zeros(0, bool)
    odd = pc.match_substring_regex(words, r"[#$%&*@^~+=<>\\_{}|\[\]]").to_numpy(zero_copy_only=False) if len(words) else np.zeros(0, bool)
    table_ = np.column_stack([filled > 0, signs, signs > 14, upper, odd, (signs <= 2) & (filled > 0)]).astype(np.float64)
    sums = segment_sum(table_[codes], bounds) if len(codes) else np.zeros((n, 6))
    count = np.maximum(sums[:, 0], 1)
    doc = np.repeat(np.arange(n), np.diff(bounds))
    distinct = np.bincount(np.unique(doc * (len(words) + 1) + codes) // (len(words) + 1), minlength=n)[:n] if len(codes) else np.zeros(n)
    lines, line_bounds = list_bounds(pc.split_pattern(texts, "\n"))
    line_codes, _ = encode_words(lines)
    n_lines = np.diff(line_bounds)
    line_doc = np.repeat(np.arange(n), n_lines)
    distinct_lines = np.bincount(np.unique(line_doc * (len(lines) + 1) + line_codes) // (len(lines) + 1), minlength=n)[:n] if len(lines) else np.zeros(n)
    out = np.column_stack([
        np.log1p(sizes), *(per[:, k] / solid for k in range(1, 8)), sums[:, 1] / count, sums[:, 2] / count, distinct / count,
        n_lines / count, 1 - distinct_lines / np.maximum(n_lines, 1), sums[:, 3] / count, sums[:, 4] / count, sums[:, 5] / count,
    ])
    out[sizes == 0] = 0
    return out


@dataclass
class QualityModel:
    edges: list[np.ndarray]
    base: float
    single: np.ndarray
    pairs: list[tuple[int, int]] = field(default_factory=list)
    double: list[np.ndarray] = field(default_factory=list)

    def bins(self, x: np.ndarray) -> np.ndarray:
        return np.column_stack([np.searchsorted(e, x[:, k], side="right") for k, e in enumerate(self.edges)])

    def raw(self, bins: np.ndarray) -> np.ndarray:
        z = self.base + sum(self.single[k][bins[:, k]] for k in range(bins.shape[1]))
        for (a, b), t in zip(self.pairs, self.double, strict=True):
            z = z + t[bins[:, a] * COARSE // BINS, bins[:, b] * COARSE // BINS]
        return z

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.raw(self.bins(x)), -40, 40)))


def _best_cut(g: np.ndarray, h: np.ndarray, ridge: float, least: float) -> tuple[float, int]:
    """Gain and place of the best cut of binned gradient sums; -1 where none has enough weight on both sides."""
    left_g, left_h = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    total_g, total_h = g.sum(), h.sum()
    gain = left_g**2 / (left_h + ridge) + (total_g - left_g) ** 2 / (total_h - left_h + ridge) - total_g**2 / (total_h + ridge)
    gain[(left_h < least) | (total_h - left_h < least)] = -1
    k = int(gain.argmax()) if len(gain) else 0
    return (float(gain[k]), k) if len(gain) and gain[k] > 0 else (0.0, -1)


def _tree(g: np.ndarray, h: np.ndarray, depth: int, ridge: float, least: float) -> np.ndarray:
    """Leaf values per bin of a tree of the given depth."""
    _, k = _best_cut(g, h, ridge, least) if depth else (0.0, -1)
    if k < 0:
        return np.full(len(g), -g.sum() / (h.sum() + ridge))
    return np.concatenate([_tree(g[: k + 1], h[: k + 1], depth - 1, ridge, least), _tree(g[k + 1 :], h[k + 1 :], depth - 1, ridge, least)])


def _pair_tree(g: np.ndarray, h: np.ndarray, ridge: float, least: float) -> tuple[np.ndarray, float]:
    """Cut the rows once, then each half along its columns; also the gain of the whole tree."""
    best, out = -np.inf, np.zeros_like(g)
    whole = g.sum() ** 2 / (h.sum() + ridge)
    for cut in range(1, g.shape[0]):
        value, made = -whole, np.zeros_like(g)
        for part in (slice(0, cut), slice(cut, None)):
            leaves = _tree(g[part].sum(axis=0), h[part].sum(axis=0), 1, ridge, least)
            made[part] = leaves
            value += -(leaves * g[part].sum(axis=0)).sum()
        if value > best:
            best, out = value, made
    return out, best


def fit_quality(x: np.ndarray, good: np.ndarray, rounds: int = 60, pair_rounds: int = 30, pairs: int = 5, rate: float = 0.15, ridge: float = 2.0, least: float = 2.0) -> QualityModel:
    """Needs both labels; with one label every score is that label's, without labels one half."""
    edges = [np.unique(np.quantile(x[:, k], np.linspace(0, 1, BINS + 1)[1:-1])) if len(x) else np.zeros(0) for k in range(len(FEATURES))]
    model = QualityModel(edges, 0.0, np.zeros((len(FEATURES), BINS)))
    if not len(good) or good.min() == good.max():
        model.base = 0.0 if not len(good) else 4.0 if good.max() else -4.0
        return model
    bins, y = model.bins(x), good.astype(np.float64)
    model.base = float(np.log(y.mean() / (1 - y.mean())))
    z = np.full(len(y), model.base)

    def slopes() -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-z))
        return p - y, np.maximum(p * (1 - p), 1e-6)

    for _ in range(rounds):
        for k in range(len(FEATURES)):
            g, h = slopes()
            step = rate * _tree(np.bincount(bins[:, k], g, BINS), np.bincount(bins[:, k], h, BINS), 2, ridge, least)
            model.single[k] += step
            z += step[bins[:, k]]
    coarse = bins * COARSE // BINS

    def grid(a: int, b: int) -> tuple[np.ndarray, np.ndarray]:
        g, h = slopes()
        cell = coarse[:, a] * COARSE + coarse[:, b]
        return np.bincount(cell, g, COARSE**2).reshape(COARSE, COARSE), np.bincount(cell, h, COARSE**2).reshape(COARSE, COARSE)

    ranked = sorted(((-_pair_tree(*grid(a, b), ridge, least)[1], a, b) for a in range(len(FEATURES)) for b in range(len(FEATURES)) if a != b))
    for _, a, b in ranked:
        if len(model.pairs) < pairs and (b, a) not in model.pairs:
            model.pairs.append((a, b))
            model.double.append(np.zeros((COARSE, COARSE)))
    for _ in range(pair_rounds):
        for (a, b), t in zip(model.pairs, model.double, strict=True):
            step = rate * _pair_tree(*grid(a, b), ridge, least)[0]
            t += step
            z += step[coarse[:, a], coarse[:, b]]
    return model


def _feature_frame(docs: DataFrame) -> DataFrame:
    def run(batches):
        for batch, texts in text_slices(batches):
            x = features(texts)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(x), pa.list_(pa.float64()))], names=["doc_id", "x"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, x array<double>")


def train_on(docs: DataFrame, labels: DataFrame, keep, per_class: int = SAMPLE_PER_CLASS) -> QualityModel:
    """Fit on the features of about per_class labelled documents of each class, taken by a hash of doc_id; only features move."""
    wanted = labels.where(keep & F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long"), F.col("quality").cast("int").alias("quality")).distinct()
    chosen = bounded_sample(wanted, "quality", per_class)
    # two classes of about per_class narrow rows: a fixed bound
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen.select("doc_id").distinct()), "doc_id", "left_semi")
    rows = _feature_frame(texts).join(F.broadcast(chosen), "doc_id").collect()
    rows = sorted(rows, key=lambda r: (r.doc_id, r.x, r.quality))
    return fit_quality(np.array([r.x for r in rows]).reshape(-1, len(FEATURES)), np.array([r.quality == 1 for r in rows], bool))


def score_documents(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id and the score of every whole text; null text is empty."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch, texts in text_slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(shared.value.scores(features(texts)))], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, score double")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per row of documents. Null text counts as empty; rows that repeat an id are scored each; equal texts score alike;
    labels that are null, not 0 or 1, or of unknown documents are left out; columns beyond doc_id and text are not read."""
    docs = table(spark, sf_dir, "documents")
    model = train_on(docs, table(spark, sf_dir, "labels"), crc_bucket("doc_id", 4) != 2)
    scored = score_documents(docs, model)
    return scored.select("doc_id", (crc_bucket("doc_id", 4) == 2).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
