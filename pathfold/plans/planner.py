"""Which closure method to run, from the algebra's properties and a few cheap statistics of the graph."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathfold.functions.algebra import PathAlgebra
from pathfold.functions.properties import levels
from pathfold.operators import bottleneck, bounded, direct, growing, islands, settle
from pathfold.operators.relation import check_domain, identity, normalise, vertices
from pathfold.plans.meter import ClosureResult
from pathfold.runtime import cut

#: Vertices up to which one task closes the whole graph.
SMALL = 1500
GROWING = ("naive", "frontier", "semi_naive", "doubling")
METHODS = (*GROWING, "pivot", "two_pass", "two_pass_tuples", "pivot_blocked", "by_levels", "settle", "settle_batched", "by_thresholds")


@dataclass(frozen=True)
class Statistics:
    n_vertices: int
    n_edges: int
    acyclic: bool | None = None
    depth: int | None = None


@dataclass(frozen=True)
class Plan:
    method: str
    permitted: tuple[str, ...]
    reason: str


def statistics(edges: DataFrame, alg: PathAlgebra, peel: bool = True) -> Statistics:
    """Sizes from one pass with a sketch; with `peel`, also whether the graph is acyclic and how deep, which takes a round per level."""
    rows = normalise(edges, alg)
    seen = rows.agg(F.count("*").alias("e"), F.approx_count_distinct("src", 0.02).alias("a"), F.approx_count_distinct("dst", 0.02).alias("b")).first()
    n = max(seen["a"], seen["b"]) if seen["a"] + seen["b"] > 2 * SMALL else vertices(rows).count()
    if alg.growable or not peel:
        return Statistics(n, seen["e"])
    _, acyclic, depth = levels(rows)
    return Statistics(n, seen["e"], acyclic, depth)


def _eliminate(alg: PathAlgebra, n: int, component: str | None) -> str:
    return "two_pass_tuples" if component or alg.dtype is object else "pivot" if n <= SMALL else "pivot_blocked"


def choose(alg: PathAlgebra, stats: Statistics, component: str | None = None, bounded_ends: bool = False) -> Plan:
    """The method and those that would be right as well. Whether cycles add may be unknown: growing finds out and `closure` then eliminates.

    Measured at sf 0.1 on 8 cores: squaring 11 s against 45 s by single lengths on the bill of materials, depth 7.
    """
    if not alg.distributive:
        return Plan("enumerate_then_fold", ("enumerate_then_fold",), "no distributivity: list the paths, then fold")
    grow = ("naive", "frontier", *(("semi_naive",) if alg.idempotent else ()), "doubling")
    fit = alg.growable or stats.acyclic is not False
    eliminate = ("pivot", "two_pass", "two_pass_tuples", "pivot_blocked") if alg.dtype is not object else ("two_pass_tuples",)
    if bounded_ends:
        return Plan("bounded", grow, "endpoints are given: grow from them alone") if fit else Plan(_eliminate(alg, stats.n_vertices, component), eliminate, "endpoints are given and cycles add: eliminate on the part in reach")
    if alg.parts or alg.name.startswith("witness"):
        return Plan("semi_naive", grow, "several labels or a witness: grow, changed tuples only")
    if alg.maximizing:
        best = "settle" if component or stats.n_vertices <= SMALL else "doubling"
        return Plan(best, (*grow, *eliminate, "settle", "settle_batched"), "maximizing: best first where a task holds a component, else squaring")
    if component:
        return Plan("two_pass_tuples", (*(grow if fit else ()), *eliminate), "components: each eliminated in a task")
    if fit and alg.fold is None:
        return Plan("semi_naive", (*grow, *eliminate), "sets: grow by new elements only")
    if fit:
        return Plan("doubling", (*grow, *eliminate, *(("by_levels",) if stats.acyclic else ())), "no cycle adds: grow by squaring")
    return Plan(_eliminate(alg, stats.n_vertices, component), eliminate, "cycles add: eliminate")


def explain(plan: Plan) -> str:
    return f"{plan.method} ({plan.reason}); permitted: {', '.join(plan.permitted)}"


def _run(edges: DataFrame, alg: PathAlgebra, method: str, reflexive: bool, component: str | None) -> ClosureResult:
    if method in GROWING:
        found = islands.closed(edges, alg, method, reflexive) if method != "naive" else None
        return found or getattr(growing, method)(edges, alg, reflexive)
    if method == "pivot_blocked":
        return direct.pivot_blocked(edges, alg, reflexive=reflexive)
    if method == "by_levels":
        return direct.by_levels(edges, alg, reflexive)
    if method == "settle":
        return settle.all_pairs(edges, alg, component, reflexive)
    if method == "settle_batched":
        return settle.batched(edges, alg, reflexive)
    if method == "by_thresholds":
        rows, _ = cut(normalise(edges, alg), "edges")
        if not bottleneck.fits(rows, alg):
            raise ValueError("by_thresholds: widest paths of a symmetric relation only")
        return bottleneck.closed(rows, reflexive, True, method)
    return direct.by_component(edges, alg, method, component, reflexive=reflexive)


def _auto(rows: DataFrame, alg: PathAlgebra, reflexive: bool, component: str | None) -> ClosureResult:
    stats = Statistics(0, 0) if component else statistics(rows, alg, peel=False)
    plan = choose(alg, stats, component)
    # best first never looks at the loops that a closure without identity wants
    method = "doubling" if plan.method == "settle" and not reflexive and not component else plan.method
    if method == "doubling" and alg.name == "widest" and bottleneck.fits(rows, alg):
        method = "by_thresholds"
    try:
        return _run(rows, alg, method, reflexive, component)
    except growing.NonAbsorptiveGraphError:
        return _run(rows, alg, _eliminate(alg, stats.n_vertices, component), reflexive, component)


def closure(edges: DataFrame, alg: PathAlgebra, method: str = "auto", reflexive: bool = True, sources: DataFrame | None = None, sinks: DataFrame | None = None, component: str | None = None) -> ClosureResult:
    """Path-folding closure by the given or the chosen method.

    With sources or sinks (frames of one column) only their pairs are built: `auto` grows from them, or, where the part of the graph in
    reach has a cycle that may add to a label, eliminates on that part; a method given by name runs on that part, and so does everything with a component
    column. Labels outside the algebra's domain are refused.
    """
    if method not in ("auto", *METHODS):
        raise ValueError(f"unknown method {method}")
    reflexive = reflexive and bounded.has_unit(alg)
    rows = edges
    if method in GROWING and not component and sources is None and sinks is None:
        check_domain(edges, alg)
        return _run(edges, alg, method, reflexive, None)  # takes the normal form itself
    if not component:
        rows, _ = cut(normalise(edges, alg), "edges")
    check_domain(rows, alg)
    if sources is None and sinks is None:
        return _auto(rows, alg, reflexive, component) if method == "auto" else _run(rows, alg, method, reflexive, component)
    if method == "auto" and not component and alg.growable:
        return bounded.closure_from(rows, alg, sources, sinks, reflexive=reflexive)
    part = rows if component else cut(bounded.reachable_part(rows, sources, sinks), "in-reach")[0]
    if method == "auto" and not component:
        # cycles in reach need not pass an end that is asked for, so they are looked for
        if levels(part)[1]:
            found = bounded.closure_from(part, alg, sources, sinks, reflexive=reflexive)
        else:
            found = _run(part, alg, _eliminate(alg, statistics(part, alg, peel=False).n_vertices, None), reflexive, None)
    else:
        found = _auto(part, alg, reflexive, component) if method == "auto" else _run(part, alg, method, reflexive, component)
    df = bounded._only(found.df, sources, sinks)
    if reflexive and not component and not alg.name.startswith("witness"):
        # the empty paths of given ends that have no edge in reach
        alone = bounded._only(bounded._only(identity(rows, alg), sources, sinks), sources, sinks).join(df.select("src", "dst"), ["src", "dst"], "left_anti")
        df = df.unionByName(alone.select(df.columns))
    return ClosureResult(df, found.meter)
