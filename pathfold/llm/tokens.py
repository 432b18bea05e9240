"""Exact tokenisation of whole texts at corpus speed, with public BPE vocabularies.

Both vocabularies split text before merging, and never merge over a space. A text is therefore cut before each space and only the
distinct pieces are split into units, whose ids are kept; ids are gathered back by piece. Texts for which the cut could matter (runs of white space, strings
of special tokens) are encoded whole. The result equals Tokenizer.encode(text, add_special_tokens=False).ids.
"""

from __future__ import annotations

import gc
import os
import re
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex

from pathfold.llm.common import encode_words, list_bounds, ragged

#: Units whose ids a worker keeps (about 40 MB); beyond them it starts anew.
CACHE_UNITS, MARK, ENCODE_BYTES = 600_000, "\0", 5 << 20
#: The split patterns stored in the two vocabulary files.
SPLITS = {
    "word": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+",
    "byte": r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+",
}
#: The printable stand-in of every byte in byte-level vocabularies: printable Latin-1 bytes stay, the others follow from U+0100.
_SHOWN = {b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174}
BYTE_CHARS = [chr(b) if b in _SHOWN else chr(256 + sum(x not in _SHOWN for x in range(b))) for b in range(256)]
#: Latin-1 letters are stable under NFC and have one-to-one lower case; pieces with any other sign take the library's full path.
SHOWN = {b: c for b, c in enumerate(BYTE_CHARS) if b}  # the mark between units stays
LETTERS = "^[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+$"
LATIN = re.compile(r"[\0\x21-\x7e\x20\n\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]*").fullmatch


class Encoder:
    """kind 'word': pieces carry no space; kind 'byte': the space belongs to the piece that follows it."""

    def __init__(self, path: str, kind: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.model, self.kind = Tokenizer.from_file(path), kind
        self.merge = self.model.model.tokenize
        self.prefix = " " if kind == "byte" else ""
        self.uncut = r"<\||[\s\x1c-\x1f\x85\p{Z}]{2}|[\s\x1c-\x1f\x85\p{Z}]$" if kind == "byte" else r"<\|"
        self.find = regex.compile(SPLITS[kind].replace(r"[^\s", rf"[^\s{MARK}") + f"|{MARK}").findall
        self._reset()

    def _reset(self) -> None:
        """Unit 0 is the mark between pieces, without ids."""
        self.units = pa.array([MARK], pa.large_string())
        self.ids = np.zeros(0, np.uint32)
        self.starts, self.lengths = np.zeros(1, np.int64), np.zeros(1, np.int64)

    def _learn(self, units: pa.Array) -> None:
        """Ids of new pre-tokens, straight from the merge model."""
        gc.disable()  # hundreds of thousands of small lists, none of them cyclic
        shown = MARK.join(units.to_pylist()).encode().decode("latin-1").translate(SHOWN).split(MARK)
        rows = list(map(self.merge, shown))
        n = np.fromiter(map(len, rows), np.int64, len(rows))
        self.starts = np.concatenate([self.starts, len(self.ids) + np.cumsum(n) - n])
        self.lengths = np.concatenate([self.lengths, n])
        self.ids = np.concatenate([self.ids, np.fromiter([t.id for row in rows for t in row], np.uint32, int(n.sum()))])
        gc.enable()
        self.units = pa.concat_arrays([self.units, units])

    def _slots(self, units: pa.Array) -> np.ndarray:
        """Number of each of these distinct units, after learning the new ones."""
        found = pc.index_in(units, value_set=self.units)
        if found.null_count:
            if len(self.units) + found.null_count > max(CACHE_UNITS, len(units) + 1):
                self._reset()
                found = pc.index_in(units, value_set=self.units)
            new = pc.is_null(found)
            base = len(self.units)
            self._learn(units.filter(new))
            slots = pc.fill_null(found, 0).to_numpy().astype(np.int64)
            slots[new.to_numpy(zero_copy_only=False)] = np.arange(base, len(self.units))
            return slots
        return found.to_numpy().astype(np.int64)

    def _split(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids of pieces that may hold several units, and their bounds. All are split in one pass, with a mark between them."""
        joined, odd = MARK.join(pieces), []
        if joined.count(MARK) != len(pieces) - 1 or not LATIN(joined):
            odd = [i for i, piece in enumerate(pieces) if MARK in piece or not LATIN(piece)]
            pieces = pieces.copy()
            whole = [x.ids for x in self.model.encode_batch_fast([pieces[i] for i in odd], add_special_tokens=False)]
            for i in odd:
                pieces[i] = ""
            joined = MARK.join(pieces)
        # the word vocabulary lower-cases before it splits, which turns 'S into a unit of its own
        codes, units = encode_words(pa.array(self.find(joined.lower() if self.kind == "word" else joined), pa.large_string()))
        slots = self._slots(units)[codes]
        lengths = self.lengths[slots]
        ids = self.ids[ragged(self.starts[slots], lengths)]
        bounds = np.concatenate([[0], np.cumsum(lengths)[slots == 0], [len(ids)]])
        if odd:
            where = np.repeat(bounds[odd], [len(x) for x in whole])
            ids = np.insert(ids, where, np.fromiter(chain.from_iterable(whole), np.uint32, len(where)))
            more = np.zeros(len(pieces) + 1, np.int64)
            more[np.array(odd) + 1] = [len(x) for x in whole]
            bounds = bounds + np.cumsum(more)
        return ids, bounds

    def _pieces(self, pieces: pa.Array, lone: np.ndarray) -> pa.Array:
        """Ids of each distinct piece. Pieces marked in `lone` are single units of Latin letters, with their space."""
        some, mixed = np.flatnonzero(lone), np.flatnonzero(~lone)
        ids, bounds = self._split(pieces.take(pa.array(mixed)).to_pylist()) if len(mixed) else (np.zeros(0, np.uint32), np.zeros(1, np.int64))
        single = pieces.take(pa.array(some))
        if self.kind == "word":
            codes, single = encode_words(pc.utf8_lower(single))
        slots = self._slots(single)
        slots = slots[codes] if self.kind == "word" else slots
        starts, lengths = np.empty(len(pieces), np.int64), np.empty(len(pieces), np.int64)
        starts[some], lengths[some] = self.starts[slots], self.lengths[slots]
        starts[mixed], lengths[mixed] = len(self.ids) + bounds[:-1], np.diff(bounds)
        flat = np.concatenate([self.ids, ids])[ragged(starts, lengths)]
        return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)), pa.array(flat))

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids of all texts and row bounds, without end ids."""
        if not len(texts):
            return np.zeros(0, np.uint32), np.zeros(1, np.int64)
        # two white-space signs in a row may belong to one group, so such texts are not cut
        whole = pc.match_substring_regex(texts, self.uncut).to_numpy(zero_copy_only=False)
        plain = pc.if_else(pa.array(whole), pa.scalar("", pa.large_string()), texts) if whole.any() else texts
        flat, bounds = list_bounds(pc.split_pattern(plain, " "))
        codes, pieces = encode_words(flat)
        lone = pc.match_substring_regex(pieces, LETTERS).to_numpy(zero_copy_only=False)
        if self.prefix:
            # a text's first piece has no space before it
            width = len(pieces)
            codes[bounds[:-1]] += width
            used = np.bincount(codes, minlength=2 * width) > 0
            codes = (np.cumsum(used) - 1)[codes]
            later, first = (pieces.filter(pa.array(x)) for x in (used[:width], used[width:]))
            empty = pa.scalar("", pa.large_string())
            pieces = pa.concat_arrays([pc.binary_join_element_wise(pa.scalar(self.prefix, pa.large_string()), later, empty), first])
            lone = np.concatenate([lone, lone])[used]
        found = self._pieces(pieces, lone).take(pa.array(codes))
        ids = found.flatten().to_numpy()
        rows = found.offsets.to_numpy().astype(np.int64)[bounds]
        if whole.any():
            parts = [ids[rows[i] : rows[i + 1]] for i in range(len(texts))]
            for i in np.flatnonzero(whole):
                parts[i] = np.asarray(self.model.encode(texts[i].as_py(), add_special_tokens=False).ids, np.uint32)
            rows = np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)
            ids = np.concatenate(parts)
        return ids, rows


_encoders: dict[tuple[str, str], Encoder] = {}


def encoder(path: str, kind: str) -> Encoder:
    """One per worker process."""
    if (path, kind) not in _encoders:
        _encoders[path, kind] = Encoder(path, kind)
    return _encoders[path, kind]


def with_end(ids: np.ndarray, rows: np.ndarray, end: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """Append the end id to every row."""
    n = len(rows) - 1
    out = np.full(len(ids) + n, end, np.uint32)
    bounds = rows + np.arange(n + 1)
    keep = np.ones(len(out), bool)
    keep[bounds[1:] - 1] = False
    out[keep] = ids
    return out, bounds


def vocabulary(name: str) -> str:
    from pathfold import _tokenizer_assets

    return _tokenizer_assets.path(name)
