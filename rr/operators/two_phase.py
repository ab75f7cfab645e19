"""Two-phase runs: the program on the reduced graph, values carried over, the program on the full graph."""

from __future__ import annotations

import time
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.operators.budget import Budget
from rr.operators.reduce import ALL_RULES, ReducedGraph, reduce_graph
from rr.operators.superstep import Prepared, RunResult, Stop, run_program
from rr.plans.graph import Graph, ordered, undirected
from rr.plans.lineage import cut


@dataclass
class TwoPhaseResult:
    values: DataFrame
    reduced: ReducedGraph
    phase1: RunResult
    phase2: RunResult | None
    measures: dict = field(default_factory=dict)


def map_results(values1: DataFrame, graph: Graph, reduced: ReducedGraph, program, rule: str = "copy") -> DataFrame:
    """id, val for every vertex of the full graph.

    'copy': survivors keep their phase-1 value, the others start anew. 'carry': an absorbed vertex takes its hub's
    value and a bypassed one its predecessor's, for programs that recover from any start: ranks, colours, and shortest
    paths in input-only form.
    """
    start = program.initval(graph).select("id", F.col("val").alias("init"))
    out = start.join(values1.select("id", F.col("val").alias("kept")), "id", "left")
    if rule == "carry":
        if program.push or program.name.startswith(("sswp", "cc")):
            raise ValueError("carried values are only safe for programs that recover from any start")
        rep = reduced.removed.where("rep is not null").select("id", "rep").join(values1.select(F.col("id").alias("rep"), F.col("val").alias("carried")), "rep").select("id", "carried")
        out = out.join(rep, "id", "left")
        return out.select("id", F.coalesce("kept", "carried", "init").alias("val"))
    return out.select("id", F.coalesce("kept", "init").alias("val"))


def differing(graph: Graph, reduced: ReducedGraph) -> DataFrame:
    """src, dst of the edges that are in one graph only, or weigh differently."""
    if reduced.changed is not None:
        return reduced.changed
    e, r = graph.edges.select("src", "dst", "w"), reduced.edges.select("src", "dst", "w")
    return e.withColumn("t", F.lit(1)).union(r.withColumn("t", F.lit(2))).groupBy("src", "dst", "w").agg(F.sum("t").alias("t")).where("t <> 3").select("src", "dst")


def seeds(graph: Graph, reduced: ReducedGraph, program, pending: DataFrame | None = None) -> DataFrame:
    """ids to re-evaluate first: removed vertices, ends of edges that differ, siblings where an out-degree changed.

    Without an edge that differs nothing but ``pending`` is left.
    """
    tag = differing(graph, reduced)
    out = tag.select(F.col("dst").alias("id"))
    if program.reads == "both" or not graph.directed:
        out = out.union(tag.select(F.col("src").alias("id")))
    if program.needs_degree:
        out = out.union(graph.edges.select("src", "dst").join(tag.select("src").distinct(), "src", "left_semi").select(F.col("dst").alias("id")))
    out = out.union(reduced.removed.select("id"))
    if pending is not None:
        out = out.union(pending.select("id"))
    return out.distinct().join(graph.vertices.select("id"), "id", "left_semi")


def lost_arcs(graph: Graph, reduced: ReducedGraph, program) -> DataFrame:
    """src, dst, w of the full graph's arcs that the reduced one lacks or weighs differently, as the program reads them.

    Where messages only improve values and phase 1 has settled, nothing else can improve them at first.
    """
    e = graph.edges.select("src", "dst", "w").join(differing(graph, reduced).select("src", "dst").distinct(), ["src", "dst"], "left_semi")
    return undirected(e) if program.reads == "both" or not graph.directed else e


def refine(graph: Graph, values: DataFrame, first: DataFrame, program, **options) -> RunResult:
    """The unchanged program on the full graph from given values, re-evaluating the seeds first."""
    return run_program(graph, program, init=values, seeds=first, **options)


def two_phase(graph: Graph, program, budget: Budget, *, rules=ALL_RULES, map_rule: str = "copy", phase1_stop: Stop | None = None, skip_refine: bool = False, reduced: ReducedGraph | None = None, ignore_new_edges: bool = False, max_iter: int | None = None, policy=None, unified: bool = False, prepared: Prepared | None = None, watch=None, **reduce_options) -> TwoPhaseResult:
    """Reduce, run on the small graph, map, and refine on the full one. The source is never part of an edit.

    unified: both phases read one stored table of both graphs. prepared: the full graph's arcs as laid out for the
    program, if they are. watch: called with the phase, the step and the values after each step.
    """
    if not graph.directed:
        graph = replace(graph, edges=cut(ordered(graph, (policy or program.policy).fold).edges, "edges"))
    protect = [program.source] if program.source is not None else []
    reduced = reduced or reduce_graph(graph, budget, rules=rules, policy=policy or program.policy, protect=protect, **reduce_options)
    began = time.time()
    if unified:
        both = cut(unify(graph, reduced), "unified")
        graph = Graph(graph.vertices, view(both, "full"), graph.directed)
        reduced = replace(reduced, edges=view(both, "reduced").join(reduced.edges.select("src", "dst", "is_new"), ["src", "dst"]) if ignore_new_edges else view(both, "reduced"), changed=both.where("not (w_full <=> w_red)").select("src", "dst"))
    e2 = reduced.edges.where("not is_new") if ignore_new_edges else reduced.edges
    small = Graph(reduced.vertices, e2.select("src", "dst", "w"), graph.directed)
    seen = (lambda phase: None) if watch is None else lambda phase: lambda step, values: watch(phase, step, values)
    one = run_program(small, program, stop=phase1_stop, max_iter=max_iter, watch=seen(1))
    t1 = time.time() - began
    began = time.time()
    mapped = cut(map_results(one.values, graph, reduced, program, map_rule), "mapped")
    if skip_refine:
        return TwoPhaseResult(mapped, reduced, one, None, {"reduce_s": reduced.stats["seconds"], "phase1_s": t1})
    if program.push and one.converged and not ignore_new_edges:
        two = run_program(graph, program, init=mapped, first_arcs=lost_arcs(graph, reduced, program), max_iter=max_iter, prepared=prepared, watch=seen(2))
    else:  # a program that sweeps by nature re-evaluates all; others start from the seeds
        two = refine(graph, mapped, cut(seeds(graph, reduced, program, one.pending), "seeds"), program, max_iter=max_iter, prepared=prepared, watch=seen(2))
    t2 = time.time() - began
    measures = {"reduce_s": reduced.stats["seconds"], "phase1_s": t1, "phase2_s": t2, "phase1_edges": one.edges_read, "phase2_edges": two.edges_read, **reduced.stats}
    return TwoPhaseResult(two.values, reduced, one, two, measures)


def unify(graph: Graph, reduced: ReducedGraph) -> DataFrame:
    """Both graphs in one table: src, dst, w_full, w_red, in_full, in_red."""
    a = graph.edges.select("src", "dst", F.col("w").alias("w_full"))
    b = reduced.edges.select("src", "dst", F.col("w").alias("w_red"))
    both = a.join(b, ["src", "dst"], "full_outer")
    # a weight is never null, so presence can be read off it
    return both.select("src", "dst", "w_full", "w_red", F.col("w_full").isNotNull().alias("in_full"), F.col("w_red").isNotNull().alias("in_red"))


def view(unified: DataFrame, which: str) -> DataFrame:
    """The edges of one graph out of the unified table; 'full' or 'reduced'."""
    return unified.where("in_full").select("src", "dst", F.col("w_full").alias("w")) if which == "full" else unified.where("in_red").select("src", "dst", F.col("w_red").alias("w"))
