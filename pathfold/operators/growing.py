"""Path-growing closure: rounds of folding composition until nothing changes. Every round is cut to the shared folder.

Correct where no cycle adds anything. For algebras that are not absorptive a self pair that would add proves the graph unfit, and the run
stops with an error instead of looping; algebras with finitely many reachable labels (`stabilising`) need no such guard.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra
from pathfold.operators import connections
from pathfold.operators.islands import UNFOLDED, NonAbsorptiveGraphError
from pathfold.operators.relation import fold_union, identity, normalise, products, vertices
from pathfold.plans.meter import ClosureResult, Meter
from pathfold.runtime import cut, drop_path


class NotFinishedError(RuntimeError):
    """The rounds ran out before the closure was whole; nothing partial is returned."""


MOST_ROUNDS = 100_000  # far beyond any path that is folded round by round; reaching it is an error


class NotIdempotentError(ValueError):
    """Dropping tuples that changed nothing would lose paths of a fold that counts each path."""


class _Run:
    def __init__(self, edges: DataFrame, alg: PathAlgebra, method: str, reflexive: bool, max_hops: int | None):
        self.alg, self.reflexive, self.hops, self.meter = alg, reflexive, max_hops, Meter(method=method)
        self.spark = edges.sparkSession
        self.edges, _ = cut(normalise(edges, alg), "edges")
        self.keys = ["src", "dst", *(["label"] if alg.fold is None else [])]
        self.paths: list[str] = []
        self.size: int | None = None

    def more(self, lengths: int) -> bool:
        """Whether paths of one more edge are wanted. Without a bound on hops the rounds only end with the paths."""
        if self.hops is None and lengths >= MOST_ROUNDS:
            raise NotFinishedError(f"{self.meter.method}: {lengths} rounds")
        return self.hops is None or lengths < self.hops

    def endless(self, lengths: int) -> None:
        """Growth from given ends may circle where no end lies: paths longer than there are vertices prove a cycle that adds."""
        if self.alg.growable or lengths < 16:
            return
        if self.size is None:
            self.size = vertices(self.edges).count()
        if lengths > self.size:
            raise NonAbsorptiveGraphError(f"a cycle adds to {self.alg.name}; use a direct method")

    def keep(self, df: DataFrame) -> DataFrame:
        out, path = cut(df, "round")
        self.paths.append(path)
        return out

    def forget(self, but: int) -> None:
        """Drop all scratch tables except the latest `but`."""
        while len(self.paths) > but:
            drop_path(self.spark, self.paths.pop(0))

    def compose(self, r: DataFrame, s: DataFrame) -> DataFrame:
        return self.alg.folded(self.meter.watch(products(r, s, self.alg)))

    def marked(self, new: DataFrame, old: DataFrame) -> DataFrame:
        """new with a column that tells which tuples old has not, or not so."""
        if self.alg.fold is None:
            return new.join(old.withColumn("known", F.lit(True)), self.keys, "left").withColumn("changed", F.col("known").isNull()).drop("known")
        was = old.select("src", "dst", *[F.col(c).alias(f"was_{c}") for c in self.alg.labels])
        same = F.lit(True)
        for c in self.alg.labels:
            same = same & F.col(c).eqNullSafe(F.col(f"was_{c}"))
        return new.join(was, ["src", "dst"], "left").withColumn("changed", ~same).select(*new.columns, "changed")

    def guard(self, df: DataFrame, with_unit: bool) -> None:
        if self.alg.growable or self.alg.absorbs is None:
            return
        bad = (F.col("label") != F.lit(self.alg.unit)) if with_unit else ~self.alg.absorbs(F.col("label"))
        if not df.where((F.col("src") == F.col("dst")) & bad).isEmpty():
            raise NonAbsorptiveGraphError(f"a cycle adds to {self.alg.name}; use a direct method")

    def result(self, df: DataFrame) -> ClosureResult:
        out = df.select("src", "dst", *self.alg.labels)
        return ClosureResult(out, self.meter.done(out.count()))


def naive(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True, max_hops: int | None = None) -> ClosureResult:
    """Everything found so far is composed with the edges anew in each round."""
    run = _Run(edges, alg, "naive", reflexive, max_hops)
    base = cut(identity(run.edges, alg), "base")[0] if reflexive else run.edges
    known = base
    while run.more(run.meter.rounds + (not reflexive)):
        new = run.keep(run.marked(fold_union(run.compose(known, run.edges), base, alg), known))
        run.meter.rounds += 1
        run.meter.settle(new.count())
        run.guard(new, reflexive)
        changed = not new.where("changed").isEmpty()
        known = new.drop("changed")
        run.forget(2)
        if not changed:
            break
    return run.result(known)


def frontier(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True, max_hops: int | None = None) -> ClosureResult:
    """Only the paths of the last length are extended, so every path is folded once; right for folds that count."""
    run = _Run(edges, alg, "frontier", reflexive, max_hops)
    if not reflexive and max_hops is None and connections.fits(run.edges, alg):
        return connections.closed(run.edges, alg, "frontier")
    known = run.keep(identity(run.edges, alg)) if reflexive else run.edges
    last = known
    lengths = 0 if reflexive else 1
    lasting: list[str] = []
    while run.more(lengths):
        last = run.keep(run.compose(last, run.edges))
        lengths += 1
        run.meter.rounds += 1
        run.meter.settle(n := last.count())
        run.guard(last, False)
        if not n:
            break
        if not alg.growable and lengths < UNFOLDED:
            lasting.append(run.paths.pop())  # where cycles that add are errors, lengths mostly end by themselves and fold once, at the end
            continue
        if lasting:
            known, lasting = run.keep(_folded_parts(run, known, lasting)), []
        new = run.keep(run.marked(fold_union(known, last, alg), known))
        stable = new.where("changed").isEmpty()
        known = new.drop("changed")
        run.forget(4)
        if stable and alg.idempotent:
            break
    if lasting:
        known, _ = cut(_folded_parts(run, known, lasting), "closure")
    return run.result(known)


def _folded_parts(run: _Run, known: DataFrame, paths: list[str]) -> DataFrame:
    return fold_union(known, run.spark.read.parquet(*paths), run.alg)


def semi_naive(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True, max_hops: int | None = None, start: DataFrame | None = None, backward: bool = False, start_hops: int = 0) -> ClosureResult:
    """Only tuples that changed in the last round are extended. `start` seeds the growth with given tuples of `start_hops` edges instead of
    all vertices; `backward` extends paths at their beginning, so that the order of chaining stays."""
    if not alg.idempotent:
        raise NotIdempotentError(alg.name)
    run = _Run(edges, alg, "semi_naive", reflexive, max_hops)
    if not reflexive and max_hops is None and start is None and connections.fits(run.edges, alg):
        return connections.closed(run.edges, alg, "semi_naive")
    known = run.keep(start) if start is not None else run.keep(identity(run.edges, alg)) if reflexive else run.edges
    delta, lengths = known, start_hops if start is not None else 0 if reflexive else 1
    while run.more(lengths):
        step = run.keep(run.compose(run.edges, delta) if backward else run.compose(delta, run.edges))
        lengths += 1
        run.meter.rounds += 1
        run.meter.settle(step.count())
        run.guard(step, False)
        new = run.keep(run.marked(fold_union(known, step, alg), known))
        delta, known = new.where("changed").drop("changed"), new.drop("changed")
        run.forget(3)
        if delta.isEmpty():
            break
        if start is not None:
            run.endless(lengths)
    return run.result(known)


def doubling(edges: DataFrame, alg: PathAlgebra, reflexive: bool = True, prune: bool | None = None) -> ClosureResult:
    """The step squares in each round: after i rounds all lengths below 2**i are in, each once.

    Where folding picks the best, step tuples that are worse than what is known are dropped before squaring.
    """
    run = _Run(edges, alg, "doubling", reflexive, None)
    prune = (alg.maximizing if prune is None else prune) and alg.fold is not None and not alg.parts
    known, step = (run.keep(identity(run.edges, alg)) if reflexive else None), run.edges
    while True:
        if run.meter.rounds >= 64:
            raise NotFinishedError("paths longer than 2**64")
        if known is None:
            new = run.keep(run.marked(step, step.where("false")))
        else:
            grown = run.compose(known, step) if reflexive else fold_union(step, run.compose(known, step), alg)
            new = run.keep(run.marked(fold_union(known, grown, alg), known))
        run.meter.rounds += 1
        run.meter.settle(new.count())
        run.guard(new, reflexive)
        stable = new.where("changed").isEmpty()
        known = new.drop("changed")
        if stable:
            break
        if prune:
            best = known.select("src", "dst", F.col("label").alias("best"))
            step = step.join(best, ["src", "dst"], "left").where(~F.coalesce(alg.better(F.col("best"), F.col("label")), F.lit(False))).drop("best")
        step = run.keep(run.compose(step, step))
        run.meter.settle(step.count())
        run.guard(step, False)
        if step.isEmpty():
            break
        run.forget(4)
    return run.result(known)
