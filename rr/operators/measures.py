"""The cost and accuracy measures of two-phase runs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.operators.reduce import ReducedGraph
from rr.operators.superstep import RunResult
from rr.operators.two_phase import TwoPhaseResult
from rr.plans.graph import Graph, undirected


def erp(reduced: ReducedGraph) -> float:
    return reduced.stats["actual_erp"]


def vertex_share(reduced: ReducedGraph) -> float:
    return reduced.stats["n_reduced"] / reduced.stats["n"] if reduced.stats["n"] else 1.0


def speedup(base_s: float, r: TwoPhaseResult) -> float:
    """Baseline time over reduction, phase 1 and phase 2 together."""
    return base_s / (r.measures["reduce_s"] + r.measures["phase1_s"] + r.measures["phase2_s"])


def phase2_savings(base_s: float, r: TwoPhaseResult) -> float:
    return 1 - r.measures["phase2_s"] / base_s


def phase_shares(base_s: float, r: TwoPhaseResult) -> dict[str, float]:
    return {k: r.measures[f"{k}_s"] / base_s for k in ("reduce", "phase1", "phase2")}


def iteration_model(base: RunResult, r: TwoPhaseResult) -> dict[str, float]:
    """Mean time an iteration and iteration counts of the baseline and both phases."""
    mean = lambda t: sum(x["ms"] for x in t) / 1000 / max(1, len(t))
    return {"P_G": mean(base.trace), "P_T": mean(r.phase1.trace), "P_G_T": mean(r.phase2.trace), "I": len(base.trace), "I1": len(r.phase1.trace), "I2": len(r.phase2.trace)}


def pays_off(i: dict[str, float]) -> bool:
    """Whether phase 1 costs less than phase 2 saves."""
    return i["I1"] * i["P_T"] < i["I"] * i["P_G"] - i["I2"] * i["P_G_T"]


def size_bound(gain: float) -> float:
    """The share of the graph that a reduced one must stay under for a gain in time."""
    return 1 - gain


def work(base: RunResult, r: TwoPhaseResult) -> dict[str, float]:
    """Machine-free work: edges read and vertex updates of both phases against the baseline's."""
    return {"base_edges": base.edges_read, "phase1_edges": r.phase1.edges_read, "phase2_edges": r.phase2.edges_read, "base_updates": base.updates, "phase1_updates": r.phase1.updates, "phase2_updates": r.phase2.updates}


def relative_error(a: DataFrame, b: DataFrame) -> float:
    """Share of vertices whose values differ."""
    j = a.select("id", F.col("val").alias("x")).join(b.select("id", F.col("val").alias("y")), "id", "full_outer")
    n, bad = j.agg(F.count("*"), F.sum((~F.col("x").eqNullSafe(F.col("y"))).cast("long"))).first()
    return (bad or 0) / n if n else 0.0


def max_abs_diff(a: DataFrame, b: DataFrame) -> float:
    """Greatest difference of finite values; infinite where only one is."""
    j = a.select("id", F.col("val").cast("double").alias("x")).join(b.select("id", F.col("val").cast("double").alias("y")), "id", "full_outer")
    return j.select(F.when(F.col("x").eqNullSafe(F.col("y")), 0.0).otherwise(F.coalesce(F.abs(F.col("x") - F.col("y")), F.lit(float("inf")))).alias("d")).agg(F.max("d")).first()[0] or 0.0


def comembership_error(g: Graph, a: DataFrame, b: DataFrame) -> float:
    """Share of edges whose ends agree in one result and not in the other."""
    both = a.select("id", F.col("val").alias("x")).join(b.select("id", F.col("val").alias("y")), "id")
    e = g.edges.select("src", "dst").join(both.select(F.col("id").alias("src"), F.col("x").alias("xs"), F.col("y").alias("ys")), "src").join(both.select(F.col("id").alias("dst"), F.col("x").alias("xd"), F.col("y").alias("yd")), "dst")
    n, bad = e.agg(F.count("*"), F.sum(((F.col("xs") == F.col("xd")) != (F.col("ys") == F.col("yd"))).cast("long"))).first()
    return (bad or 0) / n if n else 0.0


def coloring_validity(g: Graph, values: DataFrame) -> dict[str, int]:
    """Edges whose ends share a colour, and colours used."""
    v = values.select("id", "val")
    e = undirected(g.edges).select("src", "dst").join(v.select(F.col("id").alias("src"), F.col("val").alias("a")), "src").join(v.select(F.col("id").alias("dst"), F.col("val").alias("b")), "dst")
    return {"conflicts": e.where("a = b").count(), "colours": values.agg(F.countDistinct("val")).first()[0]}


def memory_ratio(graph: Graph, reduced: ReducedGraph) -> dict[str, float]:
    """Rows of the unified store, and of two separate stores, over the full graph's."""
    m, m2 = reduced.stats["m"], reduced.stats["m_reduced"]
    extra = reduced.edges.select("src", "dst").join(graph.edges.select("src", "dst"), ["src", "dst"], "left_anti").count()
    return {"unified": (m + extra) / m if m else 1.0, "separate": (m + m2) / m if m else 1.0}


def new_edge_share(graph: Graph, reduced: ReducedGraph) -> float:
    m2 = reduced.stats["m_reduced"]
    extra = reduced.edges.select("src", "dst").join(graph.edges.select("src", "dst"), ["src", "dst"], "left_anti").count()
    return extra / m2 if m2 else 0.0


def edit_summary(reduced: ReducedGraph) -> DataFrame:
    """rule, edits and edges saved."""
    return reduced.edits.groupBy("rule").agg(F.count("*").alias("edits"), F.sum("saved").alias("saved"))
