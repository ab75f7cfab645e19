"""The vertex programs. Each says where a vertex starts, what it gathers, and how values are combined."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import partial

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rr.functions import weights
from rr.operators.components import star_components
from rr.operators.local import Arrays
from rr.plans.graph import Graph, degrees, undirected
from rr.plans.lineage import cut, release

INF = float("inf")


@dataclass
class VertexProgram:
    """gather is a message of an arc (val, w); agg combines messages in any order; new is the vertex's next value.

    reads: 'in' or 'both' ways; push: messages of moved vertices alone suffice; better: whether a smaller warm start
    is safe is decided by ``recoverability``.
    """

    name: str
    initial: Callable[[Column], Column]
    gather: Callable[[Column, Column], Column]
    agg: Callable[[Column], Column]
    new: Callable[[Column, Column], Column]
    reads: str = "in"
    push: bool = False
    tol: float = 0.0
    max_iter: int | None = None
    source: int | None = None
    sweep_only: bool = False
    final_sweep: bool = False
    cyclic: bool = False
    kind: str = "double"
    policy: weights.WeightPolicy = weights.unit
    needs_degree: bool = False
    arrays: Arrays | None = None

    def start(self, g: Graph) -> DataFrame:
        return g.vertices.select("id", self.initial(F.col("id")).cast(self.kind).alias("val"))

    def prepare(self, g: Graph, arcs: DataFrame) -> DataFrame:
        return arcs

    def first_queue(self, g: Graph) -> DataFrame | None:
        if self.source is None:
            return None
        return g.edges.where(F.col("src") == self.source).select(F.col("dst").alias("id")).distinct()

    def combine(self, sent: DataFrame, values: Callable[[], DataFrame]) -> DataFrame:
        message = self.gather(F.col("val"), F.col("w"))
        return sent.groupBy("dst").agg(self.agg(message).alias("got"), F.count("*").alias("read"))

    def apply(self, old: Column, got: Column) -> Column:
        return self.new(old, got)

    def changed(self, old: Column, new: Column) -> Column:
        return F.abs(new - old) > self.tol if self.tol else ~new.eqNullSafe(old)

    def initval(self, g: Graph) -> DataFrame:
        return self.start(g)


class _Sourced(VertexProgram):
    """The source keeps its value, whatever it gathers."""

    at_source: float = 0.0

    def start(self, g: Graph) -> DataFrame:
        own = F.when(F.col("id") == self.source, F.lit(self.at_source)).otherwise(self.initial(F.col("id")))
        return g.vertices.select("id", own.cast("double").alias("val"))

    def apply(self, old: Column, got: Column) -> Column:
        return F.when(F.col("id") == self.source, F.lit(self.at_source)).otherwise(self.new(old, got))


def sssp(source: int, form: str = "self", guard: str = "cap", bound: float | None = None, policy: weights.WeightPolicy = weights.path_safe) -> VertexProgram:
    """Shortest paths from a source; weights must be positive.

    form 'self' starts from the vertex's own value and only ever lowers it; 'in' takes arcs in alone, so it can
    climb back from values that are too small. With guard 'cap' a length over ``bound``, (n - 1) times the
    greatest finite weight, becomes infinite, which ends the climb on cycles that the source can't reach.
    """
    cap = lambda x: F.when(x > bound, INF).otherwise(x) if form == "in" and guard == "cap" and bound is not None else x
    new = (lambda old, got: F.least(old, got)) if form == "self" else (lambda old, got: cap(F.coalesce(got, F.lit(INF))))
    p = _Sourced(f"sssp_{form}", lambda i: F.lit(INF), lambda v, w: v + w, F.min, new, push=form == "self", source=source, policy=policy)
    p.at_source = 0.0
    most = bound if form == "in" and guard == "cap" and bound is not None else INF
    p.arrays = Arrays(np.add, "minimum", _lower if form == "self" else partial(_lengths, most), source, 0.0)
    return p


def _own(v, w):
    return v


def _lower(old, got, has):
    return np.where(has, np.minimum(old, got), old)


def _lengths(most, old, got, has):
    new = np.where(has, got, INF)
    return np.where(new > most, INF, new)


def _wider(old, got, has):
    return np.where(has, np.maximum(old, got), old)


def _widths(old, got, has):
    return np.where(has, got, 0.0)


def _ranks(damping, old, got, has):
    return (1 - damping) + damping * got


def _taken(old, got, has):
    return np.where(has, got, 0)


def _kept(old, got, has):
    return np.where(has, got, old)


def _runs(*columns):
    """Where runs of equal rows begin."""
    new = np.ones(len(columns[0]), bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return np.flatnonzero(new)


def _smallest_free(come, group, begin, own):
    """The smallest number from 0 on that no message of a group is."""
    order = np.lexsort((come, group))
    some = _runs(group[order], come[order])
    g, v = group[order][some], come[order][some]
    start = _runs(g)
    nth = np.arange(len(g)) - np.repeat(start, np.diff(np.r_[start, len(g)]))
    return np.minimum(np.minimum.reduceat(np.where(v != nth, nth, len(g)), start), np.diff(np.r_[start, len(g)]))


def _most_frequent(come, group, begin, own):
    """The message most frequent in a group; of several the group's own value, or else the smallest."""
    order = np.lexsort((come, group))
    g, v = group[order], come[order]
    some = _runs(g, v)
    n = np.diff(np.r_[some, len(g)])
    g, v = g[some], v[some]
    start = _runs(g)
    other = v != np.repeat(own, np.diff(np.r_[start, len(g)]))
    return v[np.lexsort((v, other, -n, g))[start]]


def length_bound(g: Graph) -> float:
    """(n - 1) times the greatest finite weight; fails on a weight that isn't positive."""
    n = g.vertices.count()
    low, high = g.edges.agg(F.min("w"), F.max(F.when(F.col("w") < INF, F.col("w")))).first()
    if low is not None and low <= 0:
        raise ValueError("shortest paths need positive weights")
    return max(0, n - 1) * (high or 0.0)


def sswp(source: int, form: str = "self", policy: weights.WeightPolicy = weights.width_safe) -> VertexProgram:
    """Widest paths: the greatest least weight over all paths; the source is infinitely wide, the unreached 0."""
    new = (lambda old, got: F.greatest(old, got)) if form == "self" else (lambda old, got: F.coalesce(got, F.lit(0.0)))
    p = _Sourced(f"sswp_{form}", lambda i: F.lit(0.0), lambda v, w: F.least(v, w), F.max, new, push=form == "self", source=source, policy=policy)
    p.at_source = INF
    p.arrays = Arrays(np.minimum, "maximum", _wider if form == "self" else _widths, source, INF)
    return p


def cc() -> VertexProgram:
    """Components: the least id among a vertex and its neighbours, both ways, until nothing changes."""
    return VertexProgram("cc", lambda i: i, lambda v, w: v, F.min, lambda old, got: F.least(old, got), reads="both", push=True, kind="long", arrays=Arrays(_own, "minimum", _lower))


def cc_jump(g: Graph) -> DataFrame:
    """The same components in logarithmic rounds: id, val."""
    found = star_components(g.edges, "src", "dst")
    return g.vertices.join(found, "id", "left").select("id", F.coalesce("component", "id").alias("val"))


class _Rank(VertexProgram):
    def prepare(self, g: Graph, arcs: DataFrame) -> DataFrame:
        if not self.needs_degree:
            return arcs
        out = arcs.groupBy("src").agg(F.count("*").alias("deg"))
        return arcs.join(out, "src").select("src", "dst", F.col("deg").cast("double").alias("w"))


def pagerank(damping: float = 0.85, tol: float = 1e-6, normalize: bool = True, max_iter: int | None = None) -> VertexProgram:
    """(1 - d) + d * sum of rank / out-degree over arcs in; from 1.0. A frontier run ends with full sweeps.

    ``normalize=False`` leaves the division out, which has no fixpoint in general: it needs ``max_iter``.
    """
    if not normalize and max_iter is None:
        raise ValueError("the form without division needs max_iter")
    gather = (lambda v, w: v / w) if normalize else (lambda v, w: v)
    new = lambda old, got: F.lit(1 - damping) + damping * F.coalesce(got, F.lit(0.0))
    return _Rank("pagerank", lambda i: F.lit(1.0), gather, F.sum, new, tol=tol, max_iter=max_iter, needs_degree=normalize, final_sweep=max_iter is None, sweep_only=max_iter is not None, arrays=Arrays(np.divide if normalize else _own, "add", partial(_ranks, damping)))


def pagerank_delta(g: Graph, damping: float = 0.85, tol: float = 1e-6, max_steps: int | None = None, start: float = 0.0) -> DataFrame:
    """The same ranks by residuals: only vertices whose residual passes ``tol`` push it on. id, val.

    A residual shrinks by the damping in every step, so the steps are bounded by the tolerance; ``max_steps`` fails
    if it is passed. ``start`` is every vertex's first value. From 0 all residuals are positive and shrink by the damping
    alone; from 1, the mean rank where all vertices have arcs out, they sum to 0 and cancel as they spread.
    """
    deg = g.edges.groupBy("src").agg(F.count("*").alias("deg"))
    arcs = g.edges.select("src", "dst").join(deg, "src").repartition("src").persist()
    own = g.vertices.select("id", F.lit(start).alias("val"))
    if start:
        first = arcs.groupBy(F.col("dst").alias("id")).agg(F.sum(start / F.col("deg")).alias("got"))
        own = own.join(first, "id", "left")
    state = cut(own.select("id", "val", (1 - damping + (damping * F.coalesce("got", F.lit(0.0)) if start else 0.0) - F.col("val")).alias("res")), "state")
    is_hot = F.abs("res") > tol
    step = 0
    while state.where(is_hot).limit(1).count():
        step += 1
        if max_steps is not None and step > max_steps:
            raise RuntimeError(f"ranks have not settled after {max_steps} steps")
        sent = arcs.join(state.where(is_hot).select(F.col("id").alias("src"), "res"), "src").groupBy(F.col("dst").alias("id")).agg((damping * F.sum(F.col("res") / F.col("deg"))).alias("got"))
        new = state.join(sent, "id", "left").select("id", F.when(is_hot, F.col("val") + F.col("res")).otherwise(F.col("val")).alias("val"), (F.when(is_hot, 0.0).otherwise(F.col("res")) + F.coalesce("got", F.lit(0.0))).alias("res"))
        new = cut(new, "state")
        release(state)
        state = new
    arcs.unpersist()
    return state.select("id", (F.col("val") + F.col("res")).alias("val"))


class _Colour(VertexProgram):
    """Greedy colours along a strict order of vertices: the smallest colour no higher neighbour has."""

    ranks: DataFrame | None = None

    def prepare(self, g: Graph, arcs: DataFrame) -> DataFrame:
        # only arcs from the higher to the lower end matter
        r = self.ranks
        a = arcs.join(r.select(F.col("id").alias("src"), F.col("rank").alias("rs")), "src").join(r.select(F.col("id").alias("dst"), F.col("rank").alias("rd")), "dst")
        return a.where("rs < rd").select("src", "dst", "w")

    def combine(self, sent: DataFrame, values: Callable[[], DataFrame]) -> DataFrame:
        used = F.collect_set(F.col("val"))
        got = sent.groupBy("dst").agg(used.alias("used"), F.count("*").alias("read"))
        return got.select("dst", F.array_min(F.array_except(F.sequence(F.lit(0), F.size("used")), "used")).alias("got"), "read")


def colour_ranks(g: Graph) -> DataFrame:
    """The strict order: higher degree first, then md5 of the id."""
    both = undirected(g.edges).select("src", "dst").distinct()
    deg = both.groupBy("src").agg(F.count("*").alias("d")).withColumnRenamed("src", "id")
    r = g.vertices.select("id").join(deg, "id", "left")
    return r.select("id", F.struct((-F.coalesce("d", F.lit(0))).alias("d"), F.md5(F.col("id").cast("string")).alias("h"), F.col("id").alias("i")).alias("rank"))


def coloring(ranks: DataFrame) -> VertexProgram:
    """Priority form; ``ranks`` are those of the full graph in both phases, so the fixpoint is unique."""
    p = _Colour("coloring", lambda i: F.lit(0), lambda v, w: v, F.min, lambda old, got: F.coalesce(got, F.lit(0)), reads="both", kind="int", sweep_only=False, arrays=Arrays(_own, "", _taken, groups=_smallest_free))
    p.ranks = ranks
    return p


class _Conflict(VertexProgram):
    """A vertex that shares its colour with a higher neighbour takes the smallest colour no neighbour has."""

    ranks: DataFrame | None = None

    def prepare(self, g: Graph, arcs: DataFrame) -> DataFrame:
        r = self.ranks
        a = arcs.join(r.select(F.col("id").alias("src"), F.col("rank").alias("rs")), "src").join(r.select(F.col("id").alias("dst"), F.col("rank").alias("rd")), "dst")
        return a.select("src", "dst", (F.col("rs") < F.col("rd")).cast("double").alias("w"))

    def combine(self, sent: DataFrame, values: Callable[[], DataFrame]) -> DataFrame:
        both = sent.join(values().select(F.col("id").alias("dst"), F.col("val").alias("own")), "dst")
        got = both.groupBy("dst").agg(F.max((F.col("w") == 1) & (F.col("val") == F.col("own"))).alias("clash"), F.collect_set("val").alias("used"), F.count("*").alias("read"))
        free = F.array_min(F.array_except(F.sequence(F.lit(0), F.size("used")), "used"))
        return got.select("dst", F.when(F.col("clash"), free).alias("got"), "read")


def conflict_coloring(ranks: DataFrame) -> VertexProgram:
    """Conflict form: ends in a valid colouring, one of many."""
    p = _Conflict("conflict_coloring", lambda i: F.lit(0), lambda v, w: v, F.min, lambda old, got: F.coalesce(got, old), reads="both", kind="int", sweep_only=True)
    p.ranks = ranks
    return p


class _Label(VertexProgram):
    def combine(self, sent: DataFrame, values: Callable[[], DataFrame]) -> DataFrame:
        counts = sent.groupBy("dst", "val").agg(F.count("*").alias("n"))
        own = values().select(F.col("id").alias("dst"), F.col("val").alias("own"))
        # ties: the own label if it is among the best, else the smallest
        best = counts.join(own, "dst").groupBy("dst").agg(F.min(F.struct((-F.col("n")).alias("n"), (F.col("val") != F.col("own")).alias("other"), F.col("val").alias("label"))).alias("b"), F.sum("n").alias("read"))
        return best.select("dst", F.col("b.label").alias("got"), "read")


def communities(max_iter: int = 20, reads: str = "both") -> VertexProgram:
    """The label most frequent among neighbours; starts with own ids, bounded by ``max_iter`` or a cycle of two."""
    return _Label("communities", lambda i: i, lambda v, w: v, F.min, lambda old, got: F.coalesce(got, old), reads=reads, kind="long", max_iter=max_iter, cyclic=True, sweep_only=True, arrays=Arrays(_own, "", _kept, groups=_most_frequent))


def label_histogram(g: Graph, values: DataFrame) -> DataFrame:
    """id and a map from neighbours' labels to how many neighbours have them."""
    sent = undirected(g.edges).select("src", "dst").distinct().join(values.select(F.col("id").alias("src"), "val"), "src")
    counts = sent.groupBy("dst", "val").agg(F.count("*").alias("n"))
    return counts.groupBy(F.col("dst").alias("id")).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("val", "n")))).alias("histogram"))


def recoverability(program: str, rules, policy: str) -> str:
    """'exact', 'exact_if' (positive weights and the guard) or 'approximate' after phase 2."""
    rules = set(rules)
    safe_path, safe_width = policy in ("path_safe",), policy in ("width_safe",)
    if program.startswith("communities"):
        return "approximate"
    if program == "sssp_self":
        summed = policy in ("path_safe", "sum", "equal", "blocked")
        return "exact" if (3 not in rules or summed) and (4 not in rules or safe_path) else "approximate"
    if program == "sssp_in":
        return "exact" if not rules & {4} else "exact_if"
    if program.startswith("sswp"):
        return "exact" if (3 not in rules or policy in ("width_safe", "min")) and (4 not in rules or safe_width) else "approximate"
    return "exact"
