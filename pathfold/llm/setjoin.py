"""Exact Jaccard join of word-shingle sets, whole corpus against itself, down to the components of its links.

1. Every text becomes a set of 64-bit shingle hashes; equal sets fall together. The postings of a slice of documents travel as packed
   blobs to hash ranges, which count in how many sets each shingle occurs and send back only those that occur in two or more.
2. A set can have a partner only if three quarters of its shingles are shared at all. Such sets order their shingles by rarity; two
   sets that reach the threshold share a shingle among the first few, and only those are indexed.
3. Index lists are sorted by set size and cut in blocks; blocks whose sizes or positions rule out the threshold are skipped.
4. Relations between sets spare work twice. Each list has leader sets; every member is compared with them first, and links to a leader
   settle most members at once. For two members x, y and a common leader b, |x & b|, |y & b| bound |x & y| from both sides, so most
   of the pairs that are left are decided from the leader's answers.
5. What a list leaves open stands between its largest component and its other members. Those others are compared with the list in
   cells of bounded size, where the sets come to the cell and links that have been found spare further comparisons. Pairs never
   become rows: a cell gives back at most one link for each component that it joins.

The result is exact up to collisions of 64-bit hashes (48 bits plus the hash range's bits for shingles).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathfold.llm.common import cut, drop_path, encode_words, list_bounds, ragged, ship, table, text_slices
from pathfold.llm.components import components, join_roots

WORDS, PERCENT, FLUSH, RANGE_BYTES, STAR_ROUNDS = 5, 75, 2_000_000, 2 << 20, 2
MORE_LEADERS = range(2, 10)  # of the second round, for lists that are still open
CELL_ROWS, CELL_BYTES, CHUNK_ROWS, CHUNK_BYTES = 1024, 8 << 20, 20_000, 16 << 20
MOST_BITS, FLUSH_DOCS = 20, 20_000
_P = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def shingle_sets(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all texts end to end, and row bounds."""
    flat, bounds = list_bounds(pc.ascii_split_whitespace(pc.ascii_lower(texts)))
    codes, words = encode_words(flat)
    hashes = pd.util.hash_array(np.array(words.to_pylist(), dtype=object), categorize=False) if len(words) else np.zeros(0, np.uint64)
    filled = (pc.binary_length(words).to_numpy(zero_copy_only=False) > 0)[codes] if len(words) else np.zeros(0, bool)
    if not filled.all():  # leading or trailing white space leaves an empty word
        bounds = np.concatenate([[0], np.cumsum(filled)])[bounds]
        codes = codes[filled]
    each = hashes[codes] if len(codes) else np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        full = np.zeros(max(0, len(each) - WORDS + 1), np.uint64)
        for k in range(WORDS):
            full += each[k : k + len(full)] * _P[k]
        full = mix(full)
        rows = []
        for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
            if b - a >= WORDS:
                row = np.sort(full[a : b - WORDS + 1])
                rows.append(row[np.concatenate([[True], row[1:] != row[:-1]])])
            elif b > a:
                rows.append(mix(np.array([(each[a:b] * _P[: b - a]).sum() + np.uint64(b - a)], np.uint64)))
            else:
                rows.append(full[:0])
    return np.concatenate([full[:0], *rows]), np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int64)


PARTS = pa.schema([("range", pa.int64()), ("home", pa.int64()), ("kind", pa.int32()), ("doc_id", pa.int64()), ("n", pa.int64()), ("sig", pa.int64()), ("sig2", pa.int64()), ("local", pa.int32()), ("first", pa.bool_()), ("hash", pa.binary()), ("who", pa.binary()), ("df", pa.binary())])
PARTS_DDL = "range long, home long, kind int, doc_id long, n long, sig long, sig2 long, local int, first boolean, hash binary, who binary, df binary"


def _rows(count: int, **given) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([given[f.name] if isinstance(given.get(f.name), pa.Array) else pa.array(given[f.name], f.type) if f.name in given else pa.nulls(count, f.type) for f in PARTS], schema=PARTS)


def _postings(bits: int):
    """Documents to rows of kind 0 (one per document) and kind 1 (packed postings of one slice of documents for one hash range).

    Documents of a slice have local numbers of 16 bits: a slice is closed at FLUSH_DOCS rows and no text slice has more rows than that.
    """
    most = FLUSH << max(0, bits - 16)  # more ranges need larger slices, or packed rows would hold next to nothing

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pid, flushes = TaskContext.get().partitionId(), 0
        held: list[tuple] = []
        size = docs = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held, size, docs, flushes
            home = (pid << 24) | flushes
            flushes += 1
            ids = pa.concat_arrays([h[0] for h in held])
            hashes = np.concatenate([h[1] for h in held])
            counts = np.concatenate([np.diff(h[2]) for h in held])
            at = np.concatenate([[0], np.cumsum(counts)])
            sigs = np.zeros((2, len(counts)), np.uint64)
            full = counts > 0
            if full.any():
                with np.errstate(over="ignore"):
                    sigs[0][full] = mix(np.add.reduceat(mix(hashes + np.uint64(1)), at[:-1][full]) + counts[full].astype(np.uint64))
                    sigs[1][full] = np.bitwise_xor.reduceat(mix(hashes ^ _P[3]), at[:-1][full])
            seen: dict[tuple, int] = {}
            if len(counts) > 1 << 16:
                raise ValueError("a slice of documents outgrew its 16-bit numbers")
            local = np.array([seen.setdefault((int(n), int(a), int(b)), k) for k, (n, a, b) in enumerate(zip(counts, sigs[0], sigs[1], strict=True))], np.int32)
            own = local == np.arange(len(local))
            yield _rows(len(local), range=(int(mix(np.array([home], np.uint64))[0] >> np.uint64(64 - bits)) + np.arange(len(local))) % (1 << bits), home=np.full(len(local), home), kind=np.zeros(len(local), np.int32), doc_id=ids, n=counts, sig=sigs[0].view(np.int64), sig2=sigs[1].view(np.int64), local=local, first=own)
            keep = np.repeat(own & full, counts)
            h, who = hashes[keep], np.repeat(np.arange(len(counts), dtype=np.uint16), counts)[keep]
            order = np.argsort(h)
            h, who = h[order], who[order]
            bounds = np.searchsorted(h >> np.uint64(64 - bits), np.arange((1 << bits) + 1, dtype=np.uint64))
            low, high = h.astype(np.uint32), (h >> np.uint64(32)).astype(np.uint16)
            some = np.flatnonzero(np.diff(bounds))
            for a in range(0, len(some), 64):
                part = some[a : a + 64]
                yield _rows(len(part), range=part, home=np.full(len(part), home), kind=np.ones(len(part), np.int32), hash=[low[bounds[r] : bounds[r + 1]].tobytes() + high[bounds[r] : bounds[r + 1]].tobytes() for r in part], who=[who[bounds[r] : bounds[r + 1]].tobytes() for r in part])
            held, size, docs = [], 0, 0

        for batch, texts in text_slices(batches, rows=FLUSH_DOCS):
            hashes, bounds = shingle_sets(texts)
            held.append((batch.column(0), hashes, bounds))
            size, docs = size + len(hashes), docs + len(texts)
            if size >= most or docs >= FLUSH_DOCS:
                yield from flush()
        if held:
            yield from flush()

    return run


def _shared(bits: int):
    """One hash range: the postings of shingles in two or more sets go back to the slices they came from, with their counts."""
    return lambda part: _shared_of(part, bits)


def _shared_of(part: pa.Table, bits: int) -> pa.Table:
    part = part.combine_chunks()
    docs = part.filter(pc.equal(part["kind"], 0))
    packed = part.filter(pc.equal(part["kind"], 1))
    made = []
    if len(packed):
        homes, who = packed["home"].to_numpy(), [np.frombuffer(w, np.uint16) for w in packed["who"].to_pylist()]
        n = [len(w) for w in who]
        raw = packed["hash"].to_pylist()
        h = np.concatenate([np.frombuffer(r, np.uint32, k) for r, k in zip(raw, n, strict=True)]).astype(np.uint64) | (np.concatenate([np.frombuffer(r, np.uint16, k, 4 * k) for r, k in zip(raw, n, strict=True)]).astype(np.uint64) << np.uint64(32))
        h |= np.uint64(packed["range"][0].as_py()) << np.uint64(64 - bits)  # beyond 16 bits the two overlap and agree
        src = np.repeat(np.arange(len(n)), n)
        who = np.concatenate(who)
        order = np.argsort(h)
        h = h[order]
        edge = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        df = np.repeat(np.diff(np.append(edge, len(h))), np.diff(np.append(edge, len(h))))
        keep = df > 1
        h, df, src, who = h[keep], df[keep].astype(np.uint32), src[order[keep]], who[order[keep]]
        order = np.argsort(src, kind="stable")
        h, df, src, who = h[order], df[order], src[order], who[order]
        at = np.searchsorted(src, np.arange(len(n) + 1))
        some = np.flatnonzero(np.diff(at))
        if len(some):
            made = [_rows(len(some), range=np.zeros(len(some), np.int64), home=homes[some], kind=np.ones(len(some), np.int32), **{k: [v[at[s] : at[s + 1]].tobytes() for s in some] for k, v in (("hash", h), ("who", who), ("df", df))})]
    return pa.concat_tables([docs.cast(PARTS), pa.Table.from_batches(made, PARTS)])


SETS = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("node", pa.int64()), ("sig2", pa.int64()), ("prefix", pa.list_(pa.int64())), ("lone", pa.int64()), ("shared", pa.binary())])
SETS_DDL = "doc_id long, n long, node long, sig2 long, prefix array<long>, lone long, shared binary"


def needed(n):
    """Least number of common shingles of a set of n with any partner: ceil(0.75 n)."""
    return -(-n * PERCENT // 100)


def _sets(part: pa.Table) -> pa.Table:
    """One slice of documents: sets that can have a partner keep their shared shingles, rarest first, and their prefix of those."""
    part = part.combine_chunks()
    docs = part.filter(pc.equal(part["kind"], 0))
    packed = part.filter(pc.equal(part["kind"], 1))
    n, local, first = docs["n"].to_numpy(), docs["local"].to_numpy(), docs["first"].to_numpy(zero_copy_only=False)
    prefix: list = [None] * len(docs)
    lone: list = [None] * len(docs)
    shared: list = [None] * len(docs)
    if len(packed):
        h, who, df = (np.concatenate([np.frombuffer(x, t) for x in packed[c].to_pylist()]) for c, t in (("hash", np.uint64), ("who", np.uint16), ("df", np.uint32)))
        most = np.bincount(who, minlength=1 << 16)
        size = np.zeros(1 << 16, np.int64)
        size[local[first]] = n[first]
        live = (most >= needed(size)) & (size > 0)
        keep = live[who]
        h, who, df = h[keep], who[keep], df[keep]
        order = np.lexsort((h, df, who))
        h, who = h[order], who[order]
        at = np.searchsorted(who, np.arange((1 << 16) + 1))
        for k in np.flatnonzero(first & live[local]).tolist():
            row = h[at[local[k]] : at[local[k] + 1]]
            lone[k] = int(n[k]) - len(row)
            prefix[k] = row[: max(0, int(n[k]) - needed(int(n[k])) + 1 - lone[k])].view(np.int64)
            shared[k] = np.sort(row).tobytes()
    return pa.Table.from_arrays([docs["doc_id"], docs["n"], docs["sig"], docs["sig2"], pa.array(prefix, pa.list_(pa.int64())), pa.array(lone, pa.int64()), pa.array(shared, pa.binary())], schema=SETS)


def document_sets(docs: DataFrame) -> tuple[DataFrame, str]:
    """One row per document: doc_id, n (set size), node (the set's signature); the first of each slice with a possible partner also has its shared shingles.

    A hash range holds about RANGE_BYTES of text up to 2 TB; from there on ranges grow with the input, to about 160 MB at 100 TB.
    """
    ship(docs.sparkSession)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    size = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    bits = max(8, min(MOST_BITS, int(np.ceil(np.log2(max(1, size * 1.2 / RANGE_BYTES))))))
    spread = docs.mapInArrow(_postings(bits), PARTS_DDL)
    back = spread.groupBy("range").applyInArrow(_shared(bits), PARTS_DDL)
    return cut(back.groupBy("home").applyInArrow(_sets, SETS_DDL), "shingle-sets")


def required(a, b):
    """Least overlap of two sets of a and b shingles: 100 * o >= 75 * (a + b - o)."""
    return -(-(a + b) * PERCENT // (100 + PERCENT))


def _overlaps(batches):
    """Overlap of each pair of sorted shingle arrays."""
    for batch in batches:
        left, right = batch.column(4).to_pylist(), batch.column(5).to_pylist()
        found = [len(np.intersect1d(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), assume_unique=True)) for x, y in zip(left, right, strict=True)]
        yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(found, pa.int64())], names=["a", "b", "na", "nb", "overlap"])


def compare(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Exact overlaps of the given pairs (a, b, na, nb)."""
    left = sets.select(F.col("node").alias("a"), F.col("shared").alias("x"))
    right = sets.select(F.col("node").alias("b"), F.col("shared").alias("y"))
    joined = pairs.join(left, "a").join(right, "b").select("a", "b", "na", "nb", "x", "y")
    return joined.mapInArrow(_overlaps, "a long, b long, na long, nb long, overlap long")


#: A common shingle at these positions leaves enough behind it for the threshold.
REACH = f"{100 + PERCENT} * (1 + least({{n}} - {{pos}} - 1, {{m}} - {{at}} - 1)) >= {PERCENT} * ({{n}} + {{m}})"
LINKED = f"{100 + PERCENT} * overlap >= {PERCENT} * (na + nb)"


def decide(n: np.ndarray, pos: np.ndarray, comp: np.ndarray, leads: list[tuple[np.ndarray, np.ndarray]], rows: np.ndarray, cols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Verdict of every pair row x col of one list: 1 linked by a leader's answers, 2 to be compared, 0 neither (ruled out or same component)."""
    a, b = n[rows][:, None], n[cols][None, :]
    need = required(a, b)
    open_ = (comp[rows][:, None] != comp[cols][None, :]) & (np.minimum(a, b) * 100 >= np.maximum(a, b) * PERCENT)
    open_ &= 1 + np.minimum(a - pos[rows][:, None] - 1, b - pos[cols][None, :] - 1) >= need
    sure = np.zeros_like(open_)
    for overlap, size in leads:  # overlap with the leader, -1 where unknown
        x, y = overlap[rows][:, None], overlap[cols][None, :]
        known = (x >= 0) & (y >= 0)
        most = np.minimum(y + a - x, x + b - y)
        least = x + y - size[rows][:, None]
        open_ &= ~(known & (most < need))
        sure |= known & (least >= need)
    return np.where(open_, np.where(sure, 1, 2), 0), need


def whole_cells(batches: Iterator[pa.RecordBatch], rows: int, size: int) -> Iterator[pa.Table]:
    """Tables of complete cells from a stream in order of (h, cell), of about so many rows or bytes, or of one cell if that is larger."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if held and (sum(b.num_rows for b in held) >= rows or sum(b.nbytes for b in held) >= size):
            table = pa.Table.from_batches(held)
            h, cell = table["h"].to_numpy(), table["cell"].to_numpy()
            last = np.flatnonzero((h[1:] != h[:-1]) | (cell[1:] != cell[:-1]))
            if len(last):
                yield table.slice(0, int(last[-1]) + 1).combine_chunks()
                held = table.slice(int(last[-1]) + 1).combine_chunks().to_batches()
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _edges_of(h: np.ndarray, cell: np.ndarray) -> Iterator[tuple[int, int]]:
    edge = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (cell[1:] != cell[:-1])]))
    yield from zip(edge.tolist(), [*edge[1:].tolist(), len(h)], strict=True)


def _merged(comps: np.ndarray, root: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One link for each component that lost its own root."""
    moved = np.flatnonzero(root != np.arange(len(root)))
    return comps[moved], comps[root[moved]]


OPEN = pa.schema([("h", pa.int64()), ("cell", pa.int64()), ("side", pa.int32()), ("node", pa.int64()), ("n", pa.int64()), ("comp", pa.int64()), ("a", pa.int64()), ("b", pa.int64())])
OPEN_DDL = "h long, cell long, side int, node long, n long, comp long, a long, b long"


def _decided(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Per cell the links that follow from the leaders' answers (a, b), and the members of pairs that stay undecided."""
    for part in whole_cells(batches, CHUNK_ROWS, CHUNK_BYTES):
        order = np.lexsort((part["n"].to_numpy(), part["side"].to_numpy(), part["cell"].to_numpy(), part["h"].to_numpy()))
        h, cell, side, node, n, pos, comp, minor = (part[c].to_numpy(zero_copy_only=False)[order] for c in ("h", "cell", "side", "node", "n", "pos", "comp", "minor"))
        leads = [(part[f"o{r}"].to_numpy()[order], part[f"s{r}"].to_numpy()[order]) for r in range(STAR_ROUNDS)]
        keep = np.zeros(len(h), bool)
        links: list[tuple[np.ndarray, np.ndarray]] = []
        for start, end in _edges_of(h, cell):
            middle = start + int(np.searchsorted(side[start:end], 1))
            comps, local = np.unique(comp[start:end], return_inverse=True)
            root, unsure = np.arange(len(comps)), []
            for a in range(start, middle, 256):
                rows = np.arange(a, min(a + 256, middle))
                # sizes rise, so all columns in reach of these rows form one run; the rest is skipped
                lo = middle + int(np.searchsorted(n[middle:end], needed(n[rows[0]])))
                hi = middle + int(np.searchsorted(n[middle:end], n[rows[-1]] * 100 // PERCENT, side="right"))
                for b in range(lo, hi, 1024):
                    cols = np.arange(b, min(b + 1024, hi))
                    if min(int((n[rows] - pos[rows]).max()), int((n[cols] - pos[cols]).max())) < required(int(n[rows[0]]), int(n[cols[0]])):
                        continue
                    verdict, _ = decide(n, pos, comp, leads, rows, cols)
                    verdict[minor[cols][None, :] & (node[rows][:, None] > node[cols][None, :])] = 0  # the other way round in its own cell
                    i, j = np.nonzero(verdict)
                    sure = verdict[i, j] == 1
                    i, j = rows[i], cols[j]
                    join_roots(root, local[i[sure] - start], local[j[sure] - start])
                    unsure.append((i[~sure], j[~sure]))
            for i, j in unsure:
                apart = root[local[i - start]] != root[local[j - start]]
                keep[i[apart]] = keep[j[apart]] = True
            links.append(_merged(comps, root))
        open_ = np.flatnonzero(keep)
        found = [np.concatenate(x) for x in zip(*links, strict=True)]
        none = pa.nulls(len(open_), pa.int64())
        yield pa.RecordBatch.from_arrays([*[pa.array(x[open_], f.type) for x, f in zip((h, cell, side, node, n, comp), OPEN, strict=False)], none, none], schema=OPEN)
        yield pa.RecordBatch.from_arrays([*[pa.nulls(len(found[0]), f.type) for f in list(OPEN)[:6]], *map(pa.array, found)], schema=OPEN)


def _verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Exact comparison of the open members of each cell, those of side 0 with those of side 1; one link per component joined."""
    for part in whole_cells(batches, CHUNK_ROWS, CHUNK_BYTES):
        links: list[tuple[np.ndarray, np.ndarray]] = []
        for start, end in _edges_of(part["h"].to_numpy(), part["cell"].to_numpy()):
            cell = part.slice(start, end - start)
            side, n = cell["side"].to_numpy(), cell["n"].to_numpy()
            comps, local = np.unique(cell["comp"].to_numpy(), return_inverse=True)
            sets = [np.frombuffer(x, np.uint64) for x in cell["shared"].to_pylist()]
            shingles, codes = np.unique(np.concatenate(sets), return_inverse=True)
            bounds = np.concatenate([[0], np.cumsum([len(x) for x in sets])])
            cols = np.flatnonzero(side == 1)
            flat = codes[ragged(bounds[cols], bounds[cols + 1] - bounds[cols])]
            at = np.concatenate([[0], np.cumsum(bounds[cols + 1] - bounds[cols])])[:-1]
            mark, root = np.zeros(len(shingles), bool), np.arange(len(comps))
            for i in np.flatnonzero(side == 0).tolist():
                apart = root[local[cols]] != root[local[i]]
                if apart.any():
                    own = codes[bounds[i] : bounds[i + 1]]
                    mark[own] = True
                    overlap = np.add.reduceat(mark[flat], at, dtype=np.int64)  # no set is empty
                    mark[own] = False
                    hit = apart & ((100 + PERCENT) * overlap >= PERCENT * (n[i] + n[cols]))
                    join_roots(root, np.full(int(hit.sum()), local[i]), local[cols[hit]])
            links.append(_merged(comps, root))
        found = [np.concatenate(x) for x in zip(*links, strict=True)]
        yield pa.RecordBatch.from_arrays(list(map(pa.array, found)), names=["a", "b"])


def cells(left: DataFrame) -> tuple[DataFrame, str]:
    """The open lists in cells of bounded size: members outside a list's largest component (side 0) against all members (side 1).

    Sizes per list are written first, so the join on lists has two plain inputs and Spark can split a hot list. Returns also their path.
    """
    per = left.groupBy("h", "comp").agg(F.count("*").alias("c"), F.sum("n").alias("w"))
    per = per.groupBy("h").agg(F.max_by(F.struct("comp", "c", "w"), F.struct("c", "comp")).alias("major"), F.sum("c").alias("members"), F.sum("w").alias("weight"))
    blocks = lambda rows, weight: F.greatest(F.lit(1), F.ceil(rows / CELL_ROWS), F.ceil(weight * 8 / CELL_BYTES)).cast("int")
    per = per.select("h", F.col("major.comp").alias("major"), blocks(F.col("members"), F.col("weight")).alias("across"), blocks(F.col("members") - F.col("major.c"), F.col("weight") - F.col("major.w")).alias("down"))
    per, path = cut(per, "list-sizes")
    own = lambda count: F.pmod(F.xxhash64("node"), F.col(count)).cast("int")
    other = lambda count: F.explode(F.sequence(F.lit(0), F.col(count) - 1))
    left = left.join(per, "h").withColumn("minor", F.col("comp") != F.col("major")).drop("major")
    first = left.where("minor").withColumn("side", F.lit(0)).withColumn("row", own("down")).withColumn("col", other("across"))
    second = left.withColumn("side", F.lit(1)).withColumn("row", other("down")).withColumn("col", own("across"))
    both = first.unionByName(second).withColumn("cell", F.col("row").cast("long") * (1 << 31) + F.col("col"))
    return both.select("h", "cell", "side", "node", "n", "pos", "comp", "minor", *[f"{k}{r}" for k in "os" for r in range(STAR_ROUNDS)]), path


def open_members(lists: DataFrame, settled: DataFrame) -> DataFrame:
    """Members of the index lists that hold more than one component so far, with their component."""
    labelled = lists.join(settled, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    several = labelled.groupBy("h").agg(F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 <> c1").select("h")
    return labelled.join(several, "h", "left_semi")


def link_components(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id of every row of docs.

    Null or wordless text has an empty set, links with nothing and is its own component. Rows of equal sets are linked. Rows
    that repeat a doc_id are documents of their own. A null doc_id counts last among ids; a component of such rows alone has a null id.
    """
    spark = docs.sparkSession
    base, base_path = document_sets(docs)
    scratch = [base_path]
    # equal sets of different slices: one of them stands for all
    live = base.where(F.col("shared").isNotNull()).groupBy("node").agg(*[F.min_by(c, F.struct("sig2", "doc_id")).alias(c) for c in ("n", "prefix", "lone", "shared")])
    sets, path = cut(live, "live-sets")
    scratch.append(path)
    post = sets.where(F.size("prefix") > 0).select("node", "n", F.posexplode("prefix").alias("k", "h"), "lone").select("h", "node", "n", (F.col("k") + F.col("lone")).alias("pos"))
    many = post.groupBy("h").agg(F.count("*").alias("members"), *[F.min(F.struct(F.xxhash64("node", F.lit(r)).alias("r"), F.col("node"), F.col("n"), F.col("pos"))).alias(f"lead{r}") for r in range(STAR_ROUNDS)]).where("members > 1")
    lists, path = cut(post.join(many, "h").select("h", "node", "n", "pos", "members", *[F.col(f"lead{r}.node").alias(f"lead{r}") for r in range(STAR_ROUNDS)], *[F.col(f"lead{r}.n").alias(f"s{r}") for r in range(STAR_ROUNDS)], *[F.col(f"lead{r}.pos").alias(f"p{r}") for r in range(STAR_ROUNDS)]), "lists")
    scratch.append(path)
    # every member against the leaders of its lists
    star = None
    for r in range(STAR_ROUNDS):
        one = lists.where(F.col("node") != F.col(f"lead{r}")).where(REACH.format(n="n", pos="pos", m=f"s{r}", at=f"p{r}")).select(F.least("node", f"lead{r}").alias("a"), F.greatest("node", f"lead{r}").alias("b"), F.when(F.col("node") < F.col(f"lead{r}"), F.col("n")).otherwise(F.col(f"s{r}")).alias("na"), F.when(F.col("node") < F.col(f"lead{r}"), F.col(f"s{r}")).otherwise(F.col("n")).alias("nb"))
        star = one if star is None else star.unionByName(one)
    star = star.where(f"least(na, nb) * 100 >= greatest(na, nb) * {PERCENT}").distinct()
    answers, path = cut(compare(star, sets), "leader-answers")
    scratch.append(path)
    edges = answers.where(LINKED).select("a", "b")
    settled, settled_path = components(edges)
    scratch.append(settled_path)
    # lists that still have members of several components get more leaders; most of their members join at the first that is like them
    left = open_members(lists, settled)
    heads = left.groupBy("h").agg(*[F.min(F.struct(F.xxhash64("node", F.lit(r)).alias("r"), F.col("node"), F.col("n"), F.col("comp"), F.col("pos"))).alias(f"x{r}") for r in MORE_LEADERS])
    tried = left.join(heads.select("h", F.explode(F.array_distinct(F.array(*[F.struct(F.col(f"x{r}.node").alias("node"), F.col(f"x{r}.n").alias("n"), F.col(f"x{r}.comp").alias("comp"), F.col(f"x{r}.pos").alias("pos")) for r in MORE_LEADERS]))).alias("x")), "h").where("comp <> x.comp").where(REACH.format(n="n", pos="pos", m="x.n", at="x.pos"))
    lower = F.col("node") < F.col("x.node")
    tried = tried.select(F.least("node", "x.node").alias("a"), F.greatest("node", "x.node").alias("b"), F.when(lower, F.col("n")).otherwise(F.col("x.n")).alias("na"), F.when(lower, F.col("x.n")).otherwise(F.col("n")).alias("nb"))
    tried = tried.where(f"least(na, nb) * 100 >= greatest(na, nb) * {PERCENT}").distinct()
    joined, path = cut(compare(tried, sets).where(LINKED).select("a", "b"), "more-links")
    scratch.append(path)
    if not joined.isEmpty():
        settled, settled_path = components(settled.select(F.col("node").alias("a"), F.col("comp").alias("b")).unionByName(joined))
        scratch.append(settled_path)
    # what is left: members outside the largest component of their list, against that list
    left = open_members(lists, settled)
    both = answers.select("a", "b", "overlap").unionByName(answers.select(F.col("b").alias("a"), F.col("a").alias("b"), "overlap"))
    for r in range(STAR_ROUNDS):
        known = both.select(F.col("a").alias("node"), F.col("b").alias(f"lead{r}"), F.col("overlap").alias(f"o{r}"))
        left = left.join(known, ["node", f"lead{r}"], "left").withColumn(f"o{r}", F.when(F.col("node") == F.col(f"lead{r}"), F.col("n")).otherwise(F.coalesce(f"o{r}", F.lit(-1))))
    left, path = cut(left, "open-lists")
    scratch.append(path)
    width = int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt, path = cells(left)
    scratch.append(path)
    decided, path = cut(dealt.repartition(width, "h", "cell").sortWithinPartitions("h", "cell").mapInArrow(_decided, OPEN_DDL), "open-cells")
    scratch.append(path)
    held = decided.where("h is not null").drop("a", "b").join(sets.select("node", "shared"), "node")
    found, path = cut(held.repartition(width, "h", "cell").sortWithinPartitions("h", "cell").mapInArrow(_verified, "a long, b long"), "cell-links")
    scratch.append(path)
    more = decided.where("h is null").select("a", "b").unionByName(found)
    final, final_path = components(settled.select(F.col("node").alias("a"), F.col("comp").alias("b")).unionByName(more))
    # classes of equal sets, then the smallest doc_id of each component
    classes = base.groupBy("node", "n").agg(F.min("doc_id").alias("least")).where("n > 0").join(final, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    ids = classes.groupBy("comp").agg(F.min("least").alias("component_id"))
    named, _ = cut(classes.join(ids, "comp").select("node", "component_id"), "component-ids")
    for path in [*scratch[1:], final_path]:
        drop_path(spark, path)
    return base.join(named.withColumn("set", F.lit(1)), "node", "left").select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def op10_jaccard_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_components(table(spark, sf_dir, "documents"))


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: of each component the document of the smallest doc_id stays; a repeated row stays once.

    Rows with one doc_id but other texts are judged by that id together. Components of null ids alone stay whole.
    """
    found = link_components(docs)
    kept = found.where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("_kept")).distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept["_kept"]), "left_semi").dropDuplicates(["doc_id", "text"]).select(*docs.columns)


ORACLE_SQL = f"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, CASE WHEN len(w) < {WORDS} THEN w ELSE w[i:i + {WORDS - 1}] END AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w) - {WORDS - 2}))) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
h AS (SELECT doc_id, hash(g) AS g FROM s),
o AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS o FROM h a JOIN h b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM o JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE {100 + PERCENT} * o >= {PERCENT} * (x.n + y.n)),
r AS (SELECT doc_id AS a, doc_id AS b FROM w UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a),
c AS (SELECT a, min(b) AS component_id FROM r GROUP BY a)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, component_id FROM w JOIN c ON c.a = w.doc_id LEFT JOIN n ON n.doc_id = w.doc_id
"""
