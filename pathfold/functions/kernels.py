"""Closure kernels for one component in one task: dense matrices, sorted tuples and best-first settlement, with operation counts.

All updates of a pivot step use the labels from before that step; without this the results are wrong where cycles add something.
"""

from __future__ import annotations

import heapq
import operator
from dataclasses import dataclass, replace

import numpy as np

from pathfold.functions.algebra import PathAlgebra, _mul


@dataclass
class Counts:
    plus: int = 0
    times: int = 0
    stars: int = 0
    queue: int = 0
    guard: int = 0  # rows or tuples that the zero test let through
    settled: int = 0

    def add(self, other: Counts) -> None:
        for name, value in vars(other).items():
            setattr(self, name, getattr(self, name) + value)


EXACT = 1 << 53  # whole numbers beyond it need Python integers; floats would round them


def matrix(rows: list[tuple], n: int, alg: PathAlgebra, dtype=None) -> np.ndarray:
    a = np.full((n, n), alg.zero, dtype=dtype or alg.dtype)
    for i, j, x in rows:
        if a.dtype == object:  # of arrays: numpy would turn single whole numbers into floats
            a[[i], [j]] = alg.plus(a[[i], [j]], np.array([x], dtype=object))
        else:
            a[i, j] = alg.plus(a[i, j], x)
    return a


def _star(own, alg: PathAlgebra, dtype):
    value = alg.star(own)
    if dtype == object:
        value = np.asarray(value).item()
        value = int(value) if np.isfinite(value) and value == int(value) else value
    return value


def _through(a: np.ndarray, i: np.ndarray, k: int, alg: PathAlgebra, star: bool, counts: Counts, j: slice = slice(None)) -> None:
    """Fold the paths through k into the rows i."""
    row, first = a[k, j].copy(), a[i, k].copy()
    own = a[k, k]
    if star and own != alg.zero:
        first = alg.times(first, _star(own, alg, a.dtype))
        counts.stars += len(i)
        counts.times += len(i)
    a[i, j] = alg.plus(a[i, j], alg.times(first[:, None], row[None, :]))
    counts.times += len(i) * len(row)
    counts.plus += len(i) * len(row)
    counts.guard += len(i)


def _unit_diagonal(a: np.ndarray, alg: PathAlgebra) -> np.ndarray:
    d = np.arange(len(a))
    a[d, d] = alg.plus(a[d, d], np.full(len(a), alg.unit, dtype=a.dtype))
    return a


def pivot(a: np.ndarray, alg: PathAlgebra, star: bool = True, reflexive: bool = True, counts: Counts | None = None) -> np.ndarray:
    """Vertex by vertex: every pair takes in the paths through the pivot. Rows without an edge to the pivot are left out."""
    counts = counts or Counts()
    for k in range(len(a)):
        rows = np.flatnonzero(a[:, k] != alg.zero)
        if len(rows):
            _through(a, rows, k, alg, star, counts)
    return _unit_diagonal(a, alg) if reflexive else a


def two_pass(a: np.ndarray, alg: PathAlgebra, star: bool = True, reflexive: bool = True, counts: Counts | None = None) -> np.ndarray:
    """Row by row: first the pivots below the diagonal, then from the diagonal on, the last row's own loop included.

    A Boolean row that is full cannot change any more, and its scan ends there.
    """
    counts = counts or Counts()
    n = len(a)
    for passes in (0, 1):
        for i in range(n):
            for k in range(i) if passes == 0 else range(i, n):
                if a[i, k] != alg.zero:
                    _through(a, np.array([i]), k, alg, star, counts)
                    if a.dtype == np.bool_ and a[i].all():
                        break
    return _unit_diagonal(a, alg) if reflexive else a


#: Of single numbers, where numpy's own functions take many times as long and wrap whole numbers.
_SCALAR = {np.add: operator.add, np.minimum: min, np.maximum: max, _mul: lambda a, b: a * b if a and b else b if a else a}


def _starred(first, own, alg: PathAlgebra, star: bool, counts: Counts):
    """first ⊗ own*; without a unit, first ⊕ first ⊗ own⁺."""
    if own is None or not star:
        return first
    counts.stars += 1
    counts.times += 1
    if alg.unit is None:
        counts.plus += 1
        return alg.plus(first, alg.times(first, alg.star(own)))
    return alg.times(first, alg.star(own))


def two_pass_tuples(rows: list[tuple], alg: PathAlgebra, star: bool = True, reflexive: bool = True, counts: Counts | None = None) -> list[tuple]:
    """The row-order method over tuples sorted by source and target; a missing tuple is zero.

    A cursor runs through a source's targets in order: targets that appear ahead of it are visited, those behind it are not.
    """
    counts = counts or Counts()
    if alg.dtype is np.float64:
        alg = replace(alg, plus=_SCALAR.get(alg.plus, alg.plus), times=_SCALAR.get(alg.times, alg.times))
    table: dict = {}
    for i, j, x in rows:
        row = table.setdefault(i, {})
        row[j] = alg.plus(row[j], x) if j in row else x
    vertices = {v for i, j, _ in rows for v in (i, j)}
    empty: dict = {}
    for passes in (0, 1):
        for i in sorted(table):
            row = table[i]
            ahead = [k for k in row if (k < i if passes == 0 else k >= i)]
            heapq.heapify(ahead)
            queued = set(ahead)
            while ahead:
                k = heapq.heappop(ahead)
                counts.guard += 1
                target = dict(table.get(k, empty)) if k == i else table.get(k, empty)
                first = _starred(row[k], target.get(k), alg, star, counts)
                for j, y in target.items():
                    z = alg.times(first, y)
                    counts.times += 1
                    if alg.dtype is object and not z:
                        continue
                    if j in row:
                        row[j] = alg.plus(row[j], z)
                        counts.plus += 1
                    else:
                        row[j] = z
                        if j not in queued and j > k and (j < i if passes == 0 else j >= i):
                            queued.add(j)
                            heapq.heappush(ahead, j)
    if reflexive and alg.unit is not None:
        for v in vertices:
            row = table.setdefault(v, {})
            row[v] = alg.plus(row[v], alg.unit) if v in row else alg.unit
    return [(i, j, x) for i in sorted(table) for j, x in sorted(table[i].items())]


def settle(rows: list[tuple], alg: PathAlgebra, reflexive: bool = True, sources: set | None = None, counts: Counts | None = None) -> list[tuple]:
    """Best-first over pairs: the best tentative pair becomes final and is joined on both sides with final pairs.

    With sources, only pairs from them are settled and they grow to the right by edges alone.
    """
    counts = counts or Counts()
    sign = -1 if alg.largest else 1
    vertices = sorted({v for i, j, _ in rows for v in (i, j)})
    edges: dict = {}
    for i, j, x in rows:
        edges.setdefault(i, {})
        edges[i][j] = alg.plus(edges[i][j], x) if j in edges[i] else x
    tentative: dict = {}
    for i, row in edges.items():
        if sources is None or i in sources:
            tentative.update({(i, j): x for j, x in row.items() if i != j})
    for v in vertices:
        if sources is None or v in sources:
            tentative[v, v] = alg.unit
    heap = [(sign * x, pair) for pair, x in tentative.items()]
    heapq.heapify(heap)
    final: dict = {}
    by_source, by_target = {}, {}
    while heap:
        value, (i, j) = heapq.heappop(heap)
        counts.queue += 1
        if (i, j) in final or sign * tentative[i, j] != value:
            continue
        x = final[i, j] = tentative[i, j]
        counts.settled += 1
        by_source.setdefault(i, {})[j] = x
        by_target.setdefault(j, {})[i] = x
        if sources is not None:
            reached = [((i, k), alg.times(x, y)) for k, y in edges.get(j, {}).items()]
        else:
            reached = [((i, k), alg.times(x, y)) for k, y in by_source.get(j, {}).items()]
            reached += [((h, j), alg.times(y, x)) for h, y in by_target.get(i, {}).items()]
        counts.times += len(reached)
        for pair, z in reached:
            if pair in final:
                continue
            counts.plus += 1
            if pair not in tentative or sign * z < sign * tentative[pair]:
                tentative[pair] = z
                heapq.heappush(heap, (sign * z, pair))
                counts.queue += 1
    return sorted((i, j, x) for (i, j), x in final.items() if reflexive or i != j)


def brute_force(rows: list[tuple], alg: PathAlgebra, reflexive: bool = True, most_edges: int | None = None) -> dict:
    """By definition, for tests: fold all walks with at most most_edges edges (default: as many as there are vertices)."""
    vertices = sorted({v for i, j, _ in rows for v in (i, j)})
    total: dict = {}
    walks = [(i, j, x) for i, j, x in rows]
    for _ in range(most_edges or len(vertices)):
        for i, j, x in walks:
            total[i, j] = alg.plus(total[i, j], x) if (i, j) in total else x
        walks = [(i, l, alg.times(x, y)) for i, j, x in walks for k, l, y in rows if j == k]
        walks = [w for w in walks if not (alg.dtype is object and not w[2])]
        if alg.idempotent:  # equal ends fold early
            merged: dict = {}
            for i, j, x in walks:
                merged[i, j] = alg.plus(merged[i, j], x) if (i, j) in merged else x
            walks = [(i, j, x) for (i, j), x in merged.items()]
    if reflexive and alg.unit is not None:
        for v in vertices:
            total[v, v] = alg.plus(total[v, v], alg.unit) if (v, v) in total else alg.unit
    return total
