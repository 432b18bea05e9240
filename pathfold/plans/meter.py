"""Cost of a closure run, and the paging model of matrix access."""

from __future__ import annotations

import time
from collections import OrderedDict
from dataclasses import asdict, dataclass, field

import numpy as np
from py4j.protocol import Py4JError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


@dataclass
class Meter:
    graph: str = ""
    method: str = ""
    rounds: int = 0
    plus_ops: int = 0
    times_ops: int = 0
    star_ops: int = 0
    queue_ops: int = 0
    derivations: int = 0
    guard_ops: int = 0  # rows or tuples that the zero test let through
    settled: int = 0
    pairs: int = 0
    seconds: float = 0.0
    _began: float = field(default_factory=time.perf_counter, repr=False)
    _watched: list = field(default_factory=list, repr=False)

    def watch(self, df: DataFrame) -> DataFrame:
        """Count the rows of df (products of a join) while it runs, without another job."""
        seen = Observation()
        self._watched.append(seen)
        return df.observe(seen, F.count(F.lit(1)).alias("n"))

    def settle(self, pairs: int) -> None:
        """Take in what was watched; call after the action."""
        for seen in self._watched:
            try:
                n = seen.get["n"]
            except Py4JError:  # the join was empty and planned away with what watched it
                n = 0
            self.times_ops += n
            self.derivations += n
            self.plus_ops += max(0, n - pairs)
        self._watched.clear()

    def done(self, pairs: int) -> Meter:
        self.pairs, self.seconds = pairs, time.perf_counter() - self._began
        return self


@dataclass
class ClosureResult:
    df: DataFrame
    meter: Meter
    costs: DataFrame | None = None  # operation counts per component, where each was closed alone


COLUMNS = "graph string, method string, rounds long, plus_ops long, times_ops long, star_ops long, queue_ops long, derivations long, guard_ops long, settled long, pairs long, seconds double"


def report(spark: SparkSession, meters: list[Meter]) -> DataFrame:
    names = [c.split()[0] for c in COLUMNS.split(", ")]
    return spark.createDataFrame([tuple(asdict(m)[n] for n in names) for m in meters], COLUMNS)


def page_faults(order: str, n: int, density: float, frames: int, seed: int = 1) -> int:
    """As `page_faults_of` for a random matrix."""
    return page_faults_of(order, np.random.default_rng(seed).random((n, n)) < density, frames)


def densest(cells: list[tuple[int, int]], n: int, density: float) -> np.ndarray:
    """The matrix of the first cells of a ranked list, as many as the density asks for."""
    a = np.zeros((n, n), bool)
    for i, j in cells[: round(density * n * n)]:
        a[i, j] = True
    return a


def page_faults_of(order: str, matrix: np.ndarray, frames: int) -> int:
    """Faults of pivot elimination on a Boolean matrix with one row a page, under least-recently-used replacement.

    `column`: for each pivot, down its column, reading the pivot's row for each hit. `row`: row by row in two passes.
    """
    a, n = matrix.copy(), len(matrix)
    cache: OrderedDict[int, None] = OrderedDict()
    faults = 0

    def touch(page: int) -> None:
        nonlocal faults
        if page in cache:
            cache.move_to_end(page)
            return
        faults += 1
        cache[page] = None
        if len(cache) > frames:
            cache.popitem(last=False)

    if order == "column":
        for k in range(n):
            for i in range(n):
                touch(i)
                if a[i, k]:
                    touch(k)
                    a[i] |= a[k]
        return faults
    for passes in (0, 1):
        for i in range(n):
            touch(i)
            for k in range(i) if passes == 0 else range(i, n):
                if a[i, k]:
                    touch(k)
                    touch(i)
                    a[i] |= a[k]
    return faults
