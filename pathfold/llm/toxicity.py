"""Toxicity by a support vector machine with a gapped subsequence kernel and Nystroem landmarks.

The kernel of two words sums, over all common subsequences of three signs within five places, the product of decay**span on both
sides, divided by each word's norm; so `idiot` stays close to `idxiot` and `i-d-i-o-t`. A word's start and end count as signs. Words are
compared to a few hundred landmark words, the comparisons are whitened (Nystroem) and a squared-hinge machine is fitted on them. Labels
belong to documents: the first witness words hold a run of signs that is far denser in toxic documents than in clean ones, and fitting
alternates between choosing witnesses and refitting. A document is judged by its worst word and by how dense such words are in it, as a
long clean text meets a rare word by chance and a toxic one repeats them; the weights of these measures are calibrated on held-back documents.

The decision value is linear in the subsequence features, so the fitted machine collapses into one weight per subsequence, and
every distinct word of a slice is scored by table look-ups.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathfold.llm.common import bounded_sample, code_points, crc_bucket, encode_words, list_bounds, ragged, segment_max, segment_sum, ship, table, text_slices, trim

DECAY, REACH, WINDOW, SIGNS = 0.6, 5, 24, 128
LANDMARKS, SAMPLE_PER_CLASS, THRESHOLD, NO_WORD, SURE, LIFT = 240, 2000, 0.7, -1.5, 2.5, 10.0
RUNS = (4, 6)  # signs in a run
START, END = 28, 29
DAMPING = sum(DECAY ** (2 * b) * max(5 - b, 0) for b in range(2, REACH) for a in range(1, b))
PATTERNS = [(a, b) for b in range(2, REACH) for a in range(1, b)]


def units(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """Word codes of all texts, their row bounds, and the distinct words: lower case, stripped of all but letters and digits.

    Three or more single signs in a row (`i d i o t`) also make one joined word.
    """
    flat, bounds = list_bounds(pc.ascii_split_whitespace(pc.utf8_lower(texts)))
    codes, raw = encode_words(flat)
    del flat
    bare = pc.replace_substring_regex(raw, r"[^\p{L}\p{N}]+", "")
    del raw
    again, words = encode_words(bare)
    codes = again[codes] if len(codes) else codes
    single = (pc.utf8_length(words).to_numpy(zero_copy_only=False) == 1)[codes] if len(codes) else np.zeros(0, bool)
    if not single.any():
        return codes, bounds, words
    row = np.repeat(np.arange(len(texts)), np.diff(bounds))
    edge = np.flatnonzero(np.concatenate([[True], (single[1:] != single[:-1]) | (row[1:] != row[:-1])]))
    size = np.diff(np.append(edge, len(single)))
    runs = np.flatnonzero(single[edge] & (size >= 3))
    if not len(runs):
        return codes, bounds, words
    names = words.to_pylist()
    joined = ["".join(names[c] for c in codes[edge[k] : edge[k] + size[k]].tolist()) for k in runs]
    codes = np.concatenate([codes, len(names) + np.arange(len(joined))])
    row = np.concatenate([row, row[edge[runs]]])
    order = np.argsort(row, kind="stable")
    return codes[order], np.searchsorted(row[order], np.arange(len(texts) + 1)), pa.array(names + joined, pa.large_string())


def signs(points: np.ndarray) -> np.ndarray:
    """Signs below SIGNS of lower-case code points: letters a-z, digits (one sign), Latin-1 letters each for itself; others share 65 signs by a hash."""
    points = points.astype(np.int64)
    other = 63 + ((points * 2654435761) >> 16) % 65
    return np.select([(points >= 97) & (points <= 122), (points >= 48) & (points <= 57), (points >= 0xDF) & (points <= 0xFF)], [points - 96, 27, points - 0xDF + 30], other)


def marked(words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Signs of all words end to end, each between a start and an end sign, and the words' bounds."""
    points, at = code_points(words)
    n = len(words)
    out = np.full(len(points) + 2 * n, END, np.int64)
    bounds = at + 2 * np.arange(n + 1)
    out[bounds[:-1]] = START
    out[np.arange(len(points)) + np.repeat(2 * np.arange(n) + 1, np.diff(at))] = signs(points)
    return out, bounds


def n_pieces(lengths: np.ndarray) -> np.ndarray:
    return np.maximum(0, -(-(lengths - WINDOW) // (WINDOW // 2))) + 1


def subsequences(words: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Feature ids and weights of all pieces of the words, the pieces' bounds, norms and words. Longer words give overlapping pieces."""
    small, at = marked(words)
    length = np.diff(at)
    count = n_pieces(length)
    owner = np.repeat(np.arange(len(words)), count)
    first = at[:-1][owner] + ragged(np.zeros(len(words), np.int64), count) * (WINDOW // 2)
    size = np.minimum(WINDOW, at[1:][owner] - first)
    place = ragged(first, size)
    left = np.repeat(first + size, size) - place
    piece = np.repeat(np.arange(len(owner)), size)
    ids, weights, owners = [], [], []
    for a, b in PATTERNS:
        ok = left > b
        p = place[ok]
        ids.append((small[p] * SIGNS + small[p + a]) * SIGNS + small[p + b])
        weights.append(np.full(len(p), DECAY**b))
        owners.append(piece[ok])
    ids, weights, owners = np.concatenate(ids), np.concatenate(weights), np.concatenate(owners)
    order = np.argsort(owners, kind="stable")
    norm = np.sqrt(DAMPING + sum(DECAY ** (2 * b) * np.maximum(size - b, 0) for _, b in PATTERNS))  # short words stay unlike all
    return ids[order], weights[order], np.searchsorted(owners[order], np.arange(len(owner) + 1)), np.maximum(norm, 1e-9), owner


@dataclass
class ToxicityModel:
    weights: np.ndarray
    bias: float
    mix: np.ndarray  # of a document's measures
    shift: float

    def word_values(self, words: pa.Array) -> np.ndarray:
        """Decision value of each word: that of its worst piece."""
        values = [np.zeros(0)]
        for a in range(0, len(words), 5_000):
            ids, w, bounds, norm, owner = subsequences(words.slice(a, 5_000))
            total = segment_sum(self.weights[ids] * w, bounds) / norm + self.bias
            values.append(np.maximum.reduceat(total, np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))))
        return np.concatenate(values)

    def measures(self, texts: pa.Array) -> np.ndarray:
        codes, bounds, words = units(texts)
        return document_measures(self.word_values(words)[codes] if len(codes) else np.zeros(0), bounds)

    def scores(self, texts: pa.Array) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.measures(texts) @ self.mix + self.shift, -40, 40)))

    def sentences(self, text: str) -> list[tuple[str, float]]:
        """The sentences of one text with their scores."""
        parts = [p for p in re.split(r"(?<=[.!?])\s+|\n+", text) if p.strip()]
        return list(zip(parts, self.scores(pa.array(parts, pa.large_string())).tolist(), strict=True)) if parts else []


def document_measures(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Per document from its words' values: the worst word, the logarithm of how dense toxic words are, and that of their number."""
    worst = np.clip(segment_max(values, bounds, NO_WORD), NO_WORD, 1.0)
    hits = segment_sum(np.clip(values + 0.2, 0, 1), bounds)
    return np.column_stack([worst, np.log(0.001 + hits / (np.diff(bounds) + 10)), np.log(0.1 + hits)])


def kernel(left: pa.Array, right: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Normalised gapped-subsequence kernel of all pieces of the left words with all pieces of the right ones, and the pieces' words."""
    ids, w, bounds, norm, columns = subsequences(right)
    used = np.unique(ids)
    dense = np.zeros((len(used) + 1, len(columns)))
    np.add.at(dense, (np.searchsorted(used, ids), np.repeat(np.arange(len(columns)), np.diff(bounds))), w / np.repeat(norm, np.diff(bounds)))
    out, rows = [np.zeros((0, len(columns)))], [np.zeros(0, np.int64)]
    for a in range(0, len(left), 400):
        ids, w, bounds, norm, owner = subsequences(left.slice(a, 400))
        at = np.minimum(np.searchsorted(used, ids), max(len(used) - 1, 0))
        keep = used[at] == ids if len(used) else np.zeros(len(ids), bool)
        inside = np.concatenate([[0], np.cumsum(keep)])[bounds]
        out.append(segment_sum(dense[at[keep]] * w[keep][:, None], inside) / norm[:, None])
        rows.append(owner + a)
    return np.concatenate(out), np.concatenate(rows), columns


def _hinge(z: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    """Squared-hinge machine in the primal, by Newton steps on the margin's violators; the last column of z is constant."""
    w = np.zeros(z.shape[1])
    for _ in range(25):
        active = y * (z @ w) < 1
        za = z[active] * weight[active][:, None]
        new = np.linalg.solve(za.T @ z[active] + ridge * np.eye(z.shape[1]), za.T @ y[active])
        if np.abs(new - w).max() < 1e-6:
            break
        w = w + 0.7 * (new - w)
    return w


def _with_gap(word: str, rng: np.random.Generator) -> str:
    """The word with one sign put in: what the machine must still recognise."""
    at = int(rng.integers(1, len(word)))
    return word[:at] + chr(97 + int(rng.integers(26))) + word[at:]


def _runs(words: pa.Array, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash slots of the runs of `size` signs of each marked word; words too short for one give none."""
    small, at = marked(words)
    n = np.maximum(np.diff(at) - size + 1, 0)
    place = ragged(at[:-1], n)
    h = np.zeros(len(place), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(size):
            h = (h + small[place + k].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
    return (h >> np.uint64(44)).astype(np.int64), np.concatenate([[0], np.cumsum(n)])


def _group_weights(codes: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One over the number of documents with the same two least hashes of three words in a row: copies of a document count about once."""
    n = len(bounds) - 1
    row = np.repeat(np.arange(n), np.diff(bounds))
    h = np.zeros(len(codes), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(3):
            following = np.minimum(np.arange(len(codes)) + k, np.maximum(bounds[1:][row] - 1, 0))
            h = (h ^ (codes[following].astype(np.uint64) + np.uint64(k + 1))) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(31)
    order = np.lexsort((h, row))
    signature = np.zeros((n, 3), np.uint64)
    for k in range(2):
        some = bounds[:-1] + k < bounds[1:]
        signature[some, k] = h[order][bounds[:-1][some] + k]
        signature[some, 2] += np.uint64(1)
    _, group, size = np.unique(signature, axis=0, return_inverse=True, return_counts=True)
    return 1 / size[group.ravel()]


def first_values(words: pa.Array, codes: np.ndarray, times: np.ndarray, starts: np.ndarray, toxic: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """For each word how surely one of its runs of signs is denser in toxic documents (a z value; 0 unless LIFT times as dense)."""
    best = np.zeros(len(words))
    share = [weight[toxic].sum(), weight[~toxic].sum()]
    for size in RUNS:
        runs, at = _runs(words, size)
        slots, runs = np.unique(runs, return_inverse=True)  # only the slots that the words use
        sums, squares = np.zeros((2, len(slots))), np.zeros((2, len(slots)))
        for k in range(len(starts) - 1):
            own = codes[starts[k] : starts[k + 1]]
            if len(own):
                n = at[own + 1] - at[own]
                seen, inverse = np.unique(runs[ragged(at[own], n)], return_inverse=True)
                dense = np.bincount(inverse, np.repeat(times[starts[k] : starts[k + 1]], n), len(seen)) / (times[starts[k] : starts[k + 1]].sum() + 10)
                sums[int(toxic[k]), seen] += weight[k] * dense
                squares[int(toxic[k]), seen] += weight[k] * dense**2
        (clean, bad), (clean2, bad2) = ([x[k] / share[1 - k] for k in (0, 1)] for x in (sums, squares))
        spread = np.sqrt((bad2 - bad**2) / share[0] + (clean2 - clean**2) / share[1]) + 1e-9
        z = (bad - clean) / spread * (bad > LIFT * clean)
        best = np.maximum(best, segment_max(z[runs], at, 0.0))
    return best


def _spread(positive: np.ndarray, times: np.ndarray, words: pa.Array, wanted: int) -> np.ndarray:
    """Frequent witnesses as landmarks, a few for each beginning, so that rarer languages have theirs."""
    heads = pc.utf8_slice_codeunits(words.take(pa.array(positive)), 0, 4).to_pylist()
    order = np.argsort(-times, kind="stable").tolist()
    rank: dict[str, int] = {}
    keyed = []
    for k in order:
        rank[heads[k]] = rank.get(heads[k], 0) + 1
        keyed.append((rank[heads[k]], len(keyed), k))
    return positive[[k for _, _, k in sorted(keyed)[:wanted]]]


def fit_toxicity(texts: list[str], toxic: np.ndarray, landmarks: int = LANDMARKS, rounds: int = 3, seed: int = 5) -> ToxicityModel:
    """Needs both labels; otherwise the model scores everything by the one label that it saw (0 without labels)."""
    if not len(toxic) or toxic.min() == toxic.max():
        return ToxicityModel(np.zeros(SIGNS**3, np.float32), 0.0, np.zeros(3), 4.0 if len(toxic) and toxic.max() else -4.0)
    rng = np.random.default_rng(seed)
    codes, bounds, words = units(pa.array(texts, pa.large_string()))
    trim()  # also below: what each step of the fit frees would stay with the driver until its end
    doc = np.repeat(np.arange(len(texts)), np.diff(bounds))
    all_codes, all_bounds = codes, bounds
    pairs, times = np.unique(doc * (len(words) + 1) + codes, return_counts=True)
    doc, codes = pairs // (len(words) + 1), pairs % (len(words) + 1)
    del pairs
    starts = np.searchsorted(doc, np.arange(len(texts) + 1))
    weight_of = _group_weights(all_codes, all_bounds)
    trim()
    held = rng.random(len(texts)) < 0.25
    if min((toxic & ~held).sum(), (~toxic & ~held).sum()) == 0:
        held[:] = False
    some = np.where(held, 0.0, weight_of)
    value = first_values(words, codes, times, starts, toxic, some)
    trim()
    w1, w0 = (np.bincount(codes[m], some[doc[m]], len(words)) for m in (toxic[doc], ~toxic[doc]))
    value *= w1 / some[toxic].sum() > 4 * w0 / some[~toxic].sum()  # no word that clean documents use about as much
    negative = np.unique(codes[~toxic[doc] & ~held[doc]])
    model = ToxicityModel(np.zeros(SIGNS**3, np.float32), 0.0, np.array([1.0, 0, 0]), 0.0)
    marked_ = toxic[doc] & ~held[doc]
    sure = marked_ & (value[codes] > SURE)
    explained = np.zeros(len(texts), bool)
    explained[doc[sure]] = True
    for turn in range(rounds):
        # a document without a sure witness offers its worst word, once the machine finds one that is not clearly clean
        best = segment_max(value[codes], starts, -np.inf)
        witness = codes[sure | (marked_ & ~explained[doc] & (value[codes] == best[doc]) & (value[codes] > -0.3))] if turn else codes[sure]
        if not len(witness):
            break
        positive, seen = np.unique(witness, return_counts=True)
        worst = negative[np.argsort(-value[negative], kind="stable")[:6000]] if turn else negative[:0]
        against = np.setdiff1d(np.union1d(worst, rng.choice(negative, min(8000, len(negative)), replace=False)), positive)
        marks = words.take(pa.array(np.concatenate([_spread(positive, seen, words, landmarks * 3 // 4), rng.choice(against, min(landmarks // 4, len(against)), replace=False)])))
        gram, _, _ = kernel(marks, marks)
        e, v = np.linalg.eigh((gram + gram.T) / 2)
        use = e > 1e-3
        white = v[:, use] / np.sqrt(e[use])
        frequent = words.take(pa.array(_spread(positive, seen, words, 200))).to_pylist()
        gapped = pa.array([_with_gap(w, rng) for w in frequent for _ in range(3) if 4 <= len(w) < WINDOW], pa.large_string())
        train = pa.concat_arrays([words.take(pa.array(positive)), gapped, words.take(pa.array(against))])
        close, owner, _ = kernel(train, marks)
        x = np.ones((len(close), white.shape[1] + 1))
        x[:, :-1] = close @ white
        extra = len(gapped)
        del close, train, gapped
        trim()
        y = np.where(owner < len(positive) + extra, 1.0, -1.0)
        weight = np.concatenate([np.minimum(seen, 20), np.full(extra, 3.0), np.minimum(1 + w0[against], 10.0)])[owner]
        weight[y > 0] *= max(1.0, 0.25 * weight[y < 0].sum() / weight[y > 0].sum())
        w = _hinge(x, y, weight)
        model = ToxicityModel(collapse(marks, white @ w[:-1]), float(w[-1]), model.mix, 0.0)
        del x, y, weight, owner
        trim()
        value = model.word_values(words)
        trim()
    measures = document_measures(value[all_codes], all_bounds)
    pool = held if min(toxic[held].sum(), (~toxic[held]).sum()) >= 30 else np.ones(len(texts), bool)
    model.mix, model.shift = _logistic(measures[pool], toxic[pool], weight_of[pool])
    return model


def collapse(marks: pa.Array, alpha: np.ndarray) -> np.ndarray:
    """Weight of every subsequence in the sum of alpha times the kernel with each landmark piece."""
    ids, sub, bounds, norm, _ = subsequences(marks)
    return np.bincount(ids, np.repeat(alpha / norm, np.diff(bounds)) * sub, SIGNS**3).astype(np.float32)


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, float]:
    """Weights of the measures, none below 0, and shift of the calibrated probability: ridge regression by Newton steps, halved until the loss falls."""
    centre, scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-6)
    design = np.column_stack([(x - centre) / scale, np.ones(len(x))])
    weight, hold = weight / weight.sum(), np.array([0.03 / len(x)] * x.shape[1] + [1e-6])

    def loss(w: np.ndarray) -> float:
        z = design @ w
        return float((weight * (np.logaddexp(0, z) - y * z)).sum() + (hold * w**2).sum() / 2)

    while True:
        w = np.zeros(x.shape[1] + 1)
        for _ in range(60):
            p = 1 / (1 + np.exp(-np.clip(design @ w, -30, 30)))
            grad = design.T @ (weight * (p - y)) + hold * w
            step = np.linalg.solve((design * (weight * p * (1 - p))[:, None]).T @ design + np.diag(hold), grad)
            while loss(w - step) > loss(w) and np.abs(step).max() > 1e-9:
                step = step / 2
            w = w - step
            if np.abs(step).max() < 1e-8:
                break
        least = int(w[:-1].argmin())
        if w[least] >= 0:
            return w[:-1] / scale, float(w[-1] - (w[:-1] * centre / scale).sum())
        design[:, least] = 0.0  # more of any measure is never less toxic


def train_on(docs: DataFrame, labels: DataFrame, keep, per_class: int = SAMPLE_PER_CLASS) -> ToxicityModel:
    """Fit on about per_class labelled documents of each class among those that `keep` admits, taken by a hash of doc_id."""
    wanted = labels.where(keep & F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long"), F.col("toxic").cast("int").alias("toxic")).distinct()
    chosen = bounded_sample(wanted, "toxic", per_class)
    # the chosen labels number 2 * per_class at most in expectation, a fixed bound
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(F.col("text").isNotNull()).join(F.broadcast(chosen), "doc_id").collect()
    rows = sorted(rows, key=lambda r: (r.doc_id, r.text, r.toxic))
    model = fit_toxicity([r.text for r in rows], np.array([r.toxic == 1 for r in rows], bool))
    trim()
    return model


def score_documents(docs: DataFrame, model: ToxicityModel, extra: list[str] | None = None, name: str = "score") -> DataFrame:
    """doc_id, the columns `extra` and a score (under `name`) for every whole text; null and empty texts have no word and score lowest."""
    ship(docs.sparkSession)
    shared, extra = docs.sparkSession.sparkContext.broadcast(model), extra or []
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select("doc_id", *extra).schema] + [f"`{name}` double"])

    def run(batches):
        for batch, texts in text_slices(batches):
            kept = [batch.column(batch.schema.get_field_index(c)) for c in ["doc_id", *extra]]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(shared.value.scores(texts))], names=["doc_id", *extra, name])

    return docs.select(*dict.fromkeys(["doc_id", "text", *extra])).mapInArrow(run, schema)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per row of documents. Null and wordless texts score lowest; rows that repeat an id are scored each; equal texts score alike;
    labels that are null, not 0 or 1, or of unknown documents are left out; a document labelled both ways is learned both ways."""
    docs = table(spark, sf_dir, "documents").withColumn("doc_id", F.col("doc_id").cast("long"))
    model = train_on(docs, table(spark, sf_dir, "labels"), crc_bucket("doc_id", 3) != 1)
    scored = score_documents(docs, model)
    return scored.select("doc_id", (crc_bucket("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents scored at the threshold or above go; null and empty texts stay, and all columns are kept. The model
    learns from the whole documents table of sf_dir, by the same rule as op4. An empty table stays empty."""
    model = train_on(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), crc_bucket("doc_id", 3) != 1)
    return score_documents(docs, model, [c for c in docs.columns if c != "doc_id"], "_toxicity").where(F.col("_toxicity") < THRESHOLD).select(*docs.columns)
