"""Closure of sets of connections in bits: the label of a pair of vertices is a matrix of departures by arrivals.

A chain keeps the first leg's departure and the last leg's arrival, so the closure holds at most every departure of a source beside every
arrival of a target, however many chains there are. Growth to the right needs the legs alone: 64 departures grow together, as the bits of one
word for every arrival, in any task, over legs that all tasks share. Elimination needs all rows and runs in one task, in a bit matrix for each
pair. Legs beyond `TUPLE_LIMIT` stay with the join-based rounds.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pathfold.functions.algebra import PathAlgebra
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import cut, ship

TUPLE_LIMIT, ROWS, WORD = 1_000_000, 200_000, 64


@dataclass
class Legs:
    """Legs by vertex number: for each source its departures, for each target its arrivals, and which departure has which arrival where."""

    names: list
    deps: list[np.ndarray]  # days in order; an absent day is nan and meets nothing
    arrs: list[np.ndarray]
    edges: dict[int, dict[int, np.ndarray]]  # source, target: departures of the source by arrivals of the target

    @classmethod
    def of(cls, src: list, dst: list, dep: np.ndarray, arr: np.ndarray) -> Legs:
        names = sorted(set(src) | set(dst))
        place = {v: i for i, v in enumerate(names)}
        i, j = (np.array([place[v] for v in ends], np.int64) for ends in (src, dst))
        deps, arrs = ([np.unique(days[at == k]) for k in range(len(names))] for at, days in ((i, dep), (j, arr)))
        edges: dict[int, dict[int, np.ndarray]] = {}
        pair = i * len(names) + j
        order = np.argsort(pair, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(pair[order])) + 1):
            if len(part):
                a, b = int(i[part[0]]), int(j[part[0]])
                bits = np.zeros((len(deps[a]), len(arrs[b])), bool)
                bits[_find(deps[a], dep[part]), _find(arrs[b], arr[part])] = True
                edges.setdefault(a, {})[b] = bits
        return cls(names, deps, arrs, edges)


def _find(days: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Positions in ordered days; nan, which stands last, is found too."""
    return np.minimum(np.searchsorted(days, wanted), max(len(days) - 1, 0))


def _product(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return (x.astype(np.float32) @ y.astype(np.float32)) > 0


def waits_of(legs: Legs, alg: PathAlgebra) -> list[np.ndarray]:
    """At every vertex which arrival meets which departure."""
    return [alg.meets(a[:, None], d[None, :]) for a, d in zip(legs.arrs, legs.deps, strict=True)]


def _numbered(at: np.ndarray, days: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Vertex and day of the different (vertex, day) in order, and which of them every row has; an absent day is nan and stands last."""
    held = np.nan_to_num(days).astype(np.int64)
    low, span = held.min(), held.max() - held.min() + 2
    codes, which = np.unique(at * span + np.where(np.isnan(days), span - 1, held - low), return_inverse=True)
    return codes // span, np.where(codes % span == span - 1, np.nan, codes % span + low), which


@dataclass
class Packed:
    """Legs by the numbers of their departure and arrival, which count on through the vertices.

    A departure meets runs of arrivals. Each run is the union of two stretches, as long as the greatest power of two in it, from its first
    arrival and up to its last.
    """

    names: list
    src: np.ndarray  # of every departure
    dep: np.ndarray
    dst: np.ndarray  # of every arrival
    arr: np.ndarray
    legs: np.ndarray  # departures in order of the arrival
    first_leg: np.ndarray  # of every arrival
    stretches: list[tuple[np.ndarray, np.ndarray, np.ndarray]]  # by the power of two: runs, where each's two stretches begin
    met: np.ndarray  # departures that meet anything
    first_run: np.ndarray  # of each of them
    onward: np.ndarray  # how many legs every arrival meets

    @classmethod
    def of(cls, src: list, dst: list, dep: np.ndarray, arr: np.ndarray, alg: PathAlgebra) -> Packed:
        names = sorted(set(src) | set(dst))
        place = {v: i for i, v in enumerate(names)}
        i, j = (np.array([place[v] for v in ends], np.int64) for ends in (src, dst))
        (i, dep, departure), (j, arr, arrival) = _numbered(i, dep), _numbered(j, arr)
        order = np.argsort(arrival, kind="stable")
        out, onward = np.bincount(departure, minlength=len(dep)), np.zeros(len(arr), np.int64)
        runs = [np.zeros((3, 0), np.int64)]
        for k in np.intersect1d(i, j):
            (d, d_end), (a, a_end) = (np.searchsorted(at, [k, k + 1]) for at in (i, j))
            meets = alg.meets(arr[a:a_end, None], dep[None, d:d_end])
            onward[a:a_end] = meets @ out[d:d_end]
            turns = np.diff(np.pad(meets.T.astype(np.int8), ((0, 0), (1, 1))), axis=1)
            at, begin = np.nonzero(turns == 1)
            runs.append(np.stack([at + d, begin + a, np.nonzero(turns == -1)[1] + a]))
        at, begin, end = np.concatenate(runs, axis=1)
        power = np.frexp(end - begin)[1] - 1
        stretches = [(at_power := np.flatnonzero(power == p), begin[at_power], end[at_power] - (1 << p)) for p in range(power.max(initial=-1) + 1)]
        met, first_run = np.unique(at, return_index=True)
        return cls(names, i, dep, j, arr, departure[order], np.searchsorted(arrival[order], np.arange(len(arr))), stretches, met, first_run, onward)

    def ready(self, x: np.ndarray) -> np.ndarray:
        """For every departure the bits of all arrivals that it meets."""
        out = np.zeros(len(self.dep), x.dtype)
        if len(self.met):
            each = np.empty(sum(len(runs) for runs, _, _ in self.stretches), x.dtype)
            for p, (runs, left, right) in enumerate(self.stretches):
                if p:
                    x = x[: -(1 << p - 1)] | x[1 << p - 1 :]
                each[runs] = x[left] | x[right]
            out[self.met] = np.bitwise_or.reduceat(each, self.first_run)
        return out

    def along(self, ready: np.ndarray) -> np.ndarray:
        """For every arrival the bits of all departures of its legs."""
        return np.bitwise_or.reduceat(ready[self.legs], self.first_leg)


def grow(word: int, legs: Packed, changed_only: bool) -> tuple[np.ndarray, int, int]:
    """What a word of departures reaches, by rounds: only what the last round added is extended (`changed_only`), or all of the last length."""
    own = np.arange(word * WORD, min((word + 1) * WORD, len(legs.dep)))
    start = np.zeros(len(legs.dep), np.dtype("<u8"))
    start[own] = np.uint64(1) << (own - own[0]).astype(np.uint64)
    known = last = legs.along(start)
    rounds = chains = 0
    while True:
        chains += int(np.bitwise_count(last).astype(np.int64) @ legs.onward)
        step = legs.along(legs.ready(last))
        rounds += 1
        added = step & ~known
        if not added.any():
            return known, rounds, chains
        known = known | added
        last = added if changed_only else step


def eliminate(legs: Legs, waits: list[np.ndarray]) -> tuple[dict[int, dict[int, np.ndarray]], int]:
    """The row-order method in two passes: first the pivots before the row's own vertex, then from it on, each with its own loop's closure."""
    table = {i: {j: x.copy() for j, x in row.items()} for i, row in legs.edges.items()}
    times = 0
    for passes in (0, 1):
        for i in sorted(table):
            row, done = table[i], set()
            while ahead := [k for k in row if k not in done and (k < i if passes == 0 else k >= i) and k > max(done, default=-1)]:
                k = min(ahead)
                done.add(k)
                target = dict(table.get(k, {}))
                first, loop = row[k], target.get(k)
                while loop is not None:  # first ⊕ first ⊗ loop⁺
                    times += 1
                    more = first | _product(_product(first, waits[k]), loop)
                    if (more == first).all():
                        break
                    first = more
                ready = _product(first, waits[k])
                for j, y in target.items():
                    times += 1
                    z = _product(ready, y)
                    if j in row:
                        row[j] = row[j] | z
                    elif z.any():
                        row[j] = z
    return table, times


def fits(edges: DataFrame, alg: PathAlgebra) -> bool:
    return alg.meets is not None and edges.count() <= TUPLE_LIMIT


def _batches(names: list, kind: pa.DataType, group: np.ndarray, src: np.ndarray, dst: np.ndarray, dep: np.ndarray, arr: np.ndarray, costs: tuple[int, int]):
    """Arrow batches of elements, ends as vertex numbers: the arrivals of a group (one source, target and departure) in one row; the costs stand on the first."""
    day = lambda x: pa.array(np.nan_to_num(x).astype(np.int32), pa.int32(), mask=np.isnan(x)).cast(pa.date32())
    names = pa.array(names, kind)
    for at in range(0, len(group), ROWS):
        part = group[at : at + ROWS]
        first = np.flatnonzero(np.diff(part, prepend=-1))
        arrs = pa.ListArray.from_arrays(pa.array(np.append(first, len(part)), pa.int32()), day(arr[at : at + ROWS]))
        own = [np.zeros(len(first), np.int64), np.zeros(len(first), np.int64)]
        for c, value in zip(own, costs, strict=True):
            c[0] = value
        costs = (0, 0)
        ends = [names.take(pa.array(v[at + first])) for v in (src, dst)]
        yield pa.RecordBatch.from_arrays([*ends, day(dep[at + first]), arrs, *map(pa.array, own)], names=["src", "dst", "dep", "arrs", "rounds", "times"])


def _grown(word: int, legs: Packed, kind: pa.DataType, changed_only: bool):
    known, *costs = grow(word, legs, changed_only)
    some = max(1, ROWS // len(known))  # departures at once
    for at in range(0, WORD, some):
        shifts = np.arange(at, min(at + some, WORD), dtype=np.uint64)[:, None]
        d, a = np.nonzero(known >> shifts & np.uint64(1))
        if len(d):
            d += word * WORD + at
            yield from _batches(legs.names, kind, d * len(legs.names) + legs.dst[a], legs.src[d], legs.dst[a], legs.dep[d], legs.arr[a], costs)
            costs = (0, 0)


def _eliminated(legs: Legs, alg: PathAlgebra, kind: pa.DataType):
    table, times = eliminate(legs, waits_of(legs, alg))
    for i, row in table.items():
        for j in sorted(row):
            d, a = np.nonzero(row[j])
            if len(d):
                yield from _batches(legs.names, kind, d, np.full(len(d), i), np.full(len(d), j), legs.deps[i][d], legs.arrs[j][a], (1, times))
                times = 0


def closed(edges: DataFrame, alg: PathAlgebra, method: str) -> ClosureResult:
    """The closure of normalised legs by `semi_naive`, `frontier` or `two_pass_tuples`."""
    spark = edges.sparkSession
    ship(spark)
    meter = Meter(method=method)
    table = edges.select("src", "dst", F.unix_date("label.dep").alias("dep"), F.unix_date("label.arr").alias("arr")).toArrow()  # bounded by TUPLE_LIMIT
    kind = table.schema.field("src").type
    ends = [table.column(c).to_pylist() for c in ("src", "dst")]
    days = [table.column(c).cast(pa.float64()).to_numpy() for c in ("dep", "arr")]
    schema = edges.select("src", "dst").schema.add("dep", "date").add("arrs", T.ArrayType(T.DateType())).add("rounds", "long").add("times", "long")
    whole = method == "two_pass_tuples"
    if not len(table):
        return ClosureResult(edges.select("src", "dst", "label"), meter.done(0))
    legs = Legs.of(*ends, *days) if whole else Packed.of(*ends, *days, alg)
    shared = spark.sparkContext.broadcast(legs)

    def run(batches):
        for batch in batches:
            for k in batch.column(0).to_pylist():
                yield from _eliminated(shared.value, alg, kind) if whole else _grown(k, shared.value, kind, method == "semi_naive")

    pieces = 1 if whole else -(-len(legs.dep) // WORD)
    numbers = spark.range(0, pieces, 1, min(pieces, 4 * spark.sparkContext.defaultParallelism))
    found, _ = cut(numbers.mapInArrow(run, schema), "connections")
    cost = found.agg(F.coalesce(F.max("rounds"), F.lit(0)).alias("r"), F.coalesce(F.sum("times"), F.lit(0)).alias("t"), F.coalesce(F.sum(F.size("arrs")), F.lit(0)).alias("n")).first()
    shared.destroy()
    meter.rounds, meter.times_ops, meter.derivations = cost["r"], cost["t"], cost["t"]
    each = found.select("src", "dst", "dep", F.explode("arrs").alias("arr"))
    return ClosureResult(each.select("src", "dst", F.struct("dep", "arr").alias("label")), meter.done(cost["n"]))
