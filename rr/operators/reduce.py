"""Reduction of a graph to a budget: propose, arbitrate, cut, rewrite; aggressive rules only if still needed.

Rules 1-4 are decided with a few numbers a vertex (``arbitration.choose``). An edge is dropped by them exactly if one
of its ends belongs to a winner, so the rewrite filters edges by their ends and never sorts them; edges thinned at hubs go
by a hash. Only created edges, shortcuts and what a user's rules drop are matched edge by edge.
"""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from rr.functions import weights as W
from rr.operators import local_reduce, superstep
from rr.operators import rules as R
from rr.operators.arbitration import arbitrate, choose
from rr.operators.budget import Budget, cut_edits
from rr.plans import graph as G
from rr.plans.graph import Graph, degrees, ordered
from rr.plans.lineage import cut, release

ALL_RULES = (1, 2, 3, 4, 5, 6)
EDIT = "prio string, rule byte, v long, saved long"


@dataclass
class ReducedGraph:
    vertices: DataFrame
    edges: DataFrame  # src, dst, w, is_new
    removed: DataFrame  # id, rule, rep
    edits: DataFrame  # prio, rule, v, saved
    stats: dict = field(default_factory=dict)
    made: DataFrame | None = None  # prio, rule, v, via, src, dst, w, w1, w2: created edges before folding
    changed: DataFrame | None = None  # src, dst of edges in one graph only, or of another weight

    def graph(self, directed: bool = True) -> Graph:
        return Graph(self.vertices, self.edges.select("src", "dst", "w"), directed)


def _untouched_by(p: R.Proposals, protect: DataFrame | None) -> R.Proposals:
    """Proposals none of whose edges has a protected end."""
    if protect is None:
        return p
    ids = protect.select(F.col("id").alias("x"))
    ends = p.claims.select("prio", F.explode(F.array("src", "dst")).alias("x"))
    own = p.edits.select("prio", F.col("v").alias("x"))
    bad = ends.union(own).join(ids, "x", "left_semi").select("prio").distinct()
    return R.Proposals(p.edits.join(bad, "prio", "left_anti"), p.claims.join(bad, "prio", "left_anti"), p.added)


def _ordered(g: Graph, a: Column, b: Column) -> tuple[Column, Column]:
    """Ends of an edge as stored."""
    return (a, b) if g.directed else (F.least(a, b), F.greatest(a, b))


def relay_edges(g: Graph, edits: DataFrame, policy: W.WeightPolicy, full: bool = False) -> DataFrame:
    """prio, src, dst, w of the edges that stand for bypassed vertices; none where both ends are one vertex.

    full: with v, via, w1 and w2, the vertex and the weights that an edge was made of.
    """
    e = edits.where("rule = 3").select("prio", "v")
    if g.directed:
        into = g.edges.select("src", F.col("dst").alias("v"), F.col("w").alias("w1"))
        out = g.edges.select(F.col("src").alias("v"), "dst", F.col("w").alias("w2"))
        both = e.join(into, "v").join(out, "v").where("src <> dst")
    else:
        ends = g.arcs().select(F.col("src").alias("v"), F.struct(F.col("dst").alias("end"), "w").alias("a"))
        two = e.join(ends, "v").groupBy("prio", "v").agg(F.min("a").alias("a"), F.max("a").alias("b"))
        both = two.select("prio", "v", F.col("a.end").alias("src"), F.col("b.end").alias("dst"), F.col("a.w").alias("w1"), F.col("b.w").alias("w2")).where("src <> dst")
    out = both.select("prio", "src", "dst", policy.relay(F.col("w1"), F.col("w2")).alias("w"), "v", F.col("v").alias("via"), "w1", "w2")
    return out if full else out.select("prio", "src", "dst", "w")


def absorbed_edges(g: Graph, edits: DataFrame, policy: W.WeightPolicy, full: bool = False) -> DataFrame:
    """prio, src, dst, w of edges redirected to and from absorbing hubs, loops left out.

    full: every edge before folding, with v, via, w1 and w2 (w2 is null for an edge out of a hub).
    """
    m = R.members_of(g, edits.where("rule = 4").select("v", "prio")).select("prio", "hub", "member")
    arcs = g.arcs()
    to_hub = arcs.select(F.col("src").alias("member"), F.col("dst").alias("hub"), F.col("w").alias("w2"))
    into = m.join(to_hub, ["member", "hub"]).join(arcs.select("src", F.col("dst").alias("member"), F.col("w").alias("w1")), "member")
    into = into.select("prio", "src", F.col("hub").alias("dst"), policy.moved(F.col("w1"), F.col("w2")).alias("w"), F.col("hub").alias("v"), F.col("member").alias("via"), "w1", "w2")
    both = into.where("src <> dst")
    if g.directed:
        out = m.join(g.edges.select(F.col("src").alias("member"), "dst", "w"), "member")
        out = out.select("prio", F.col("hub").alias("src"), "dst", policy.fresh(F.col("w")).alias("w"), F.col("hub").alias("v"), F.col("member").alias("via"), F.col("w").alias("w1"), F.lit(None).cast("double").alias("w2"))
        both = both.union(out.where("src <> dst"))
    own = m.select("prio", F.col("member").alias("x"))
    both = both.join(own.withColumnRenamed("x", "src"), ["prio", "src"], "left_anti").join(own.withColumnRenamed("x", "dst"), ["prio", "dst"], "left_anti")
    if not g.directed:
        a, b = _ordered(g, F.col("src"), F.col("dst"))
        both = both.withColumns({"src": a, "dst": b})
    both = both.select("prio", "src", "dst", "w", "v", "via", "w1", "w2")
    return both if full else both.groupBy("prio", "src", "dst").agg((F.max if policy.fold == "max" else F.min)("w").alias("w"))


def _with_saved(won: DataFrame, edits: DataFrame, added: DataFrame) -> DataFrame:
    """Edits with the edges each saves; won(prio, src, dst): an edge dropped by two counts for the first."""
    lost = won.groupBy("src", "dst").agg(F.min("prio").alias("prio")).groupBy("prio").agg(F.count("*").alias("lost"))
    made = added.groupBy("prio").agg(F.count("*").alias("made"))
    e = edits.join(lost, "prio", "left").join(made, "prio", "left")
    return e.select("prio", F.col("rule").cast("byte").alias("rule"), "v", (F.coalesce("lost", F.lit(0)) - F.coalesce("made", F.lit(0))).alias("saved"))


def _rest(budget: Budget, m: int, saved: int, count: int) -> int | None:
    return budget.deficit(m, saved, count)


class _Reduction:
    """One pass over a graph, step by step."""

    def __init__(self, g: Graph, budget: Budget, rules, hub_threshold, order: str, protect, policy: W.WeightPolicy, seed: int, rounds: int | None):
        self.began = time.time()
        self.spark = g.edges.sparkSession
        if not g.directed:
            g = replace(g, edges=cut(ordered(g, policy.fold).edges, "edges"))
        self.g, self.budget, self.rules, self.order, self.policy, self.seed, self.rounds = g, budget, rules, order, policy, seed, rounds
        self.kept: list[DataFrame] = []
        self.deg = self.keep(degrees(g))
        self.n, twice = self.deg.agg(F.count("*"), F.coalesce(F.sum(F.col("ind") + F.col("outd")), F.lit(0))).first()
        self.m = twice // 2
        both = F.col("ind") if g.directed else F.col("ind") + F.col("outd")
        self.hub = int(self.deg.agg(F.percentile(both, F.lit(0.99))).first()[0] or 0) if hub_threshold == "auto" else hub_threshold
        self.guard = self.spark.createDataFrame([(x,) for x in protect], "id long") if protect else None
        none = lambda schema: self.spark.createDataFrame([], schema)
        self.edits, self.saved, self.count = none(EDIT), 0, 0
        self.gone = none("id long")  # removed vertices
        self.removed = none("id long, rule byte, rep long")
        self.touched = none("id long")
        self.live = g.edges.select("src", "dst", "w")  # edges still there
        self.lost: list[DataFrame] = []  # src, dst of edges that went, by stage
        self.pinned: DataFrame | None = None
        self.made = none("prio string, src long, dst long, w double, v long, via long, w1 double, w2 double")

    def keep(self, df: DataFrame) -> DataFrame:
        self.kept.append(cut(df, "kept"))
        return self.kept[-1]

    def _go(self, marked: DataFrame) -> int:
        """Take the edges of ``marked`` (src, dst, w, lost) that are lost out of those still there; how many went."""
        seen = Observation()
        marked = cut(marked.observe(seen, F.count_if("lost").alias("n")), "marked")
        self.live = marked.where("not lost").select("src", "dst", "w")
        self.lost.append(marked.where("lost").select("src", "dst"))
        return seen.get["n"]

    def _without(self, gone: DataFrame) -> DataFrame:
        """Edges still there, lost if an end is among ``gone`` (id)."""
        ends = [gone.select(F.col("id").alias(c), F.lit(True).alias(f"at_{c}")) for c in ("src", "dst")]
        e = self.live.join(ends[0], "src", "left").join(ends[1], "dst", "left")
        return e.select("src", "dst", "w", (F.coalesce("at_src", F.lit(False)) | F.coalesce("at_dst", F.lit(False))).alias("lost"))

    def _drop(self, edges: DataFrame) -> int:
        """Take single edges (src, dst) out."""
        e = self.live.join(edges.select("src", "dst", F.lit(True).alias("at")).distinct(), ["src", "dst"], "left")
        return self._go(e.select("src", "dst", "w", F.coalesce("at", F.lit(False)).alias("lost")))

    def _guarded(self, own: DataFrame) -> DataFrame:
        """Applications that claim no edge with a protected end."""
        if self.guard is None:
            return own
        arcs = self.g.edges.select("src", "dst").union(self.g.edges.select("dst", "src"))
        near = arcs.join(F.broadcast(self.guard.select(F.col("id").alias("src"))), "src", "left_semi").select(F.col("dst").alias("x"))
        near = near.union(self.guard.select(F.col("id").alias("x"))).distinct()
        bad = own.join(near, "x", "left_semi").select("v").union(self.guard.select(F.col("id").alias("v"))).distinct()
        return own.join(bad, "v", "left_anti")

    def first_stage(self, chain: str) -> None:
        """Rules 1-4 by the vertices they own."""
        g, policy = self.g, self.policy
        matched = self.keep(R.first_match(g, self.rules, self.hub, self.deg))
        found = {r["rule"] for r in matched.select("rule").distinct().collect()}
        if not found:
            return
        chains = None
        if chain == "whole" and 3 in self.rules:
            if not g.directed:
                raise ValueError("whole chains are for directed graphs")
            chains = self.keep(R.relay_runs(g, policy.relay))
        own = self.keep(R.owners(g, matched, self.seed, self.order, chains))
        own = own if self.guard is None else self.keep(self._guarded(own))
        # pure drops go together: without others there is nothing to choose
        won = choose(g.edges, own, self.rounds, self.m) if found & {3, 4} else own.select("v", "rule").distinct()
        won = self.keep(won.select(R.priority_of(F.col("rule"), F.col("v"), self.seed, self.order).alias("prio"), "rule", "v"))
        if not won.count():
            return

        def created(edits: DataFrame) -> DataFrame:
            cols = ["prio", "src", "dst", "w", "v", "via", "w1", "w2"]
            if chains is None:
                one = relay_edges(g, edits, policy, True).select(cols)
            else:
                runs = R.relay_chains(g, policy.relay).where("head <> tail").withColumns({"via": F.col("v"), "w1": F.lit(None).cast("double"), "w2": F.lit(None).cast("double")})
                one = edits.where("rule = 3").select("prio", "v").join(runs.withColumnsRenamed({"head": "src", "tail": "dst"}), "v").select(cols)
            return one.unionByName(absorbed_edges(g, edits, policy, True).select(cols))

        made = self.keep(created(won)) if found & {3, 4} else self.made
        once = made.groupBy("prio", "src", "dst").agg(F.first("v").alias("v"))
        mine = own.join(won.select("v", "prio"), "v", "left_semi").join(won.select("v", "prio"), "v").select("x", "prio", "v", "rule")
        self.gone = self.keep(mine.select(F.col("x").alias("id")).distinct())
        need = _rest(self.budget, self.m, 0, 0)
        first = mine.groupBy("x").agg(F.min("prio").alias("prio"))
        e = g.edges.select("src", "dst").join(first.select(F.col("x").alias("src"), F.col("prio").alias("p1")), "src", "left").join(first.select(F.col("x").alias("dst"), F.col("prio").alias("p2")), "dst", "left")
        scored = cut(_with_saved(e.select("src", "dst", F.least("p1", "p2").alias("prio")).where("prio is not null"), won, once), "scored")
        saved, count = scored.agg(F.coalesce(F.sum("saved"), F.lit(0)), F.count("*")).first()
        if need is not None and (saved if self.budget.percent is not None else count) > need:
            scored = cut(cut_edits(scored, need, "saved" if self.budget.percent is not None else None), "edits")
            mine = mine.join(scored.select("prio"), "prio", "left_semi")
            made = made.join(scored.select("prio"), "prio", "left_semi")
            self.gone = self.keep(mine.select(F.col("x").alias("id")).distinct())
            saved, count = scored.agg(F.coalesce(F.sum("saved"), F.lit(0)), F.count("*")).first()
        self.edits, self.saved, self.count, self.made = scored, saved, count, made
        self._go(self._without(self.gone))
        mine = self.keep(mine)
        into = g.edges if g.directed else g.arcs()
        before = into.select(F.col("dst").alias("id"), F.col("src").alias("rep"))
        relays = mine.where("rule = 3").select(F.col("x").alias("id")).join(before, "id").groupBy("id").agg(F.min("rep").alias("rep"))
        rep = F.when(F.col("rule") == 4, F.col("v"))
        out = mine.groupBy(F.col("x").alias("id")).agg(F.min("rule").cast("byte").alias("rule"), F.min(rep).alias("hub"))
        self.removed = cut(out.join(relays, "id", "left").select("id", "rule", F.coalesce("hub", F.when(F.col("rule") == 3, F.col("rep"))).alias("rep")), "removed")
        arcs = g.edges.select("src", "dst").union(g.edges.select("dst", "src"))
        near = arcs.join(self.gone.select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id"))
        self.touched = self.keep(near.union(self.gone).union(mine.select(F.col("v").alias("id"))).distinct())

    def first_stage_by_claims(self, interference: str) -> None:
        """Rules 1-4 and a user's rules by their claims, edge by edge or on the edges' ends."""
        g, policy = self.g, self.policy
        matched = cut(R.first_match(g, self.rules, self.hub, self.deg), "matched")
        p = None
        for r in (x for x in self.rules if x in R.STAGE1 or x in R.USER_RULES):
            q = R.STAGE1[r](g, matched, self.seed, self.order) if r in R.STAGE1 else R.USER_RULES[r][1](g, self.deg, r, self.order)
            p = q if p is None else p.union(q)
        if p is None:
            return
        p = _untouched_by(p, self.guard)
        own = cut(p.added, "added") if p.added is not None else None
        p = R.Proposals(cut(p.edits, "edits"), cut(p.claims, "claims"))
        winners = self.keep(arbitrate(p, interference, self.rounds))
        won = p.edits.join(winners, "prio", "left_semi")
        cols = ["prio", "src", "dst", "w", "v", "via", "w1", "w2"]

        def created(edits: DataFrame) -> DataFrame:
            out = relay_edges(g, edits, policy, True).select(cols).unionByName(absorbed_edges(g, edits, policy, True).select(cols))
            if own is not None:
                blank = lambda t: F.lit(None).cast(t)
                out = out.unionByName(own.join(edits.select("prio", "v"), "prio").select("prio", "src", "dst", "w", "v", blank("long").alias("via"), blank("double").alias("w1"), blank("double").alias("w2")))
            return out

        drops = p.claims.join(winners, "prio", "left_semi").where("mode <> 'S' and src <> dst").select("prio", "src", "dst")
        once = created(won).select("prio", "src", "dst").distinct()
        scored = cut(_with_saved(drops, won, once), "scored")
        self.edits = cut(cut_edits(scored, _rest(self.budget, self.m, 0, 0), "saved" if self.budget.percent is not None else None), "edits")
        claims = cut(p.claims.join(self.edits.select("prio"), "prio", "left_semi"), "claims")
        self.saved, self.count = self.edits.agg(F.coalesce(F.sum("saved"), F.lit(0)), F.count("*")).first()
        self.made = self.keep(created(self.edits))
        self._drop(claims.where("mode <> 'S' and src <> dst"))
        self.pinned = claims.where("mode = 'S'").select("src", "dst")
        self.touched = self.keep(claims.select(F.explode(F.array("src", "dst")).alias("id")).union(self.edits.select(F.col("v").alias("id"))).distinct())
        member = R.members_of(g, self.edits.where("rule = 4").select("v")).select(F.col("member").alias("id"), F.lit(4).cast("byte").alias("rule"), F.col("hub").alias("rep"))
        before = g.edges.select(F.col("src").alias("rep"), F.col("dst").alias("id"))
        relay = self.edits.where("rule = 3").select(F.col("v").alias("id"), "rule").join(before, "id").select("id", "rule", "rep")
        ends = self.edits.where("rule in (1, 2)").select(F.col("v").alias("id"), "rule", F.lit(None).cast("long").alias("rep"))
        self.removed = cut(ends.union(relay).union(member).groupBy("id").agg(F.min("rule").alias("rule"), F.min("rep").alias("rep")), "removed")

    def free(self) -> DataFrame:
        """Vertices that no edit so far has touched."""
        out = self.g.vertices.select("id").join(self.touched, "id", "left_anti")
        return out if self.guard is None else out.join(self.guard, "id", "left_anti")

    def shortcuts(self, interference: str, per_vertex: str) -> None:
        """Rule 5."""
        need = _rest(self.budget, self.m, self.saved, self.count)
        g = self.g
        p = R.cut_shortcut(g, self.keep(self.free()), self.seed, self.order, per_vertex)
        # witnesses must still be there: no end of theirs was removed, and they were not dropped alone
        ends = p.claims.where("src <> dst").select("prio", F.explode(F.array("src", "dst")).alias("id"))
        gone = self.gone if self.guard is None else self.gone.union(self.guard)
        bad = ends.join(gone, "id", "left_semi").select("prio")
        for lost in self.lost:
            bad = bad.union(p.claims.where("src <> dst").join(lost.distinct(), ["src", "dst"], "left_semi").select("prio"))
        bad = self.keep(bad.distinct())
        p = R.Proposals(p.edits.join(bad, "prio", "left_anti"), p.claims.join(bad, "prio", "left_anti"))
        won = arbitrate(p, interference, self.rounds)
        edits = cut(cut_edits(p.edits.join(won, "prio", "left_semi").withColumn("saved", F.lit(1).cast("long")), need, None), "edits")
        claims = cut(p.claims.join(edits.select("prio"), "prio", "left_semi"), "claims")
        drops, pins = claims.where("mode = 'X' and src <> dst").select("src", "dst"), claims.where("src <> dst").select("src", "dst")
        self._drop(drops)
        self.pinned = pins if self.pinned is None else self.pinned.union(pins)
        k = edits.count()
        self.edits, self.saved, self.count = self.edits.unionByName(edits), self.saved + k, self.count + k
        self.touched = self.keep(self.touched.union(claims.where("mode = 'X'").select(F.explode(F.array("src", "dst")).alias("id"))).distinct())

    def thin(self, method: str, rate: float) -> None:
        """Rule 6; under a count of edits, the first hubs in priority order at a given rate."""
        need, g = _rest(self.budget, self.m, self.saved, self.count), self.g
        free = self.free()
        hubs = self.deg.where(F.col("ind") > self.hub).join(free, "id", "left_semi")
        if self.budget.percent is not None:
            total = hubs.agg(F.coalesce(F.sum("ind"), F.lit(0))).first()[0]
            if not total:
                return
            rate = min(1.0, need / total)
        else:
            first = hubs.select(R.priority(6, F.col("id"), self.seed, self.order).alias("prio"), "id", F.lit(1).cast("long").alias("saved"))
            free = self.keep(cut_edits(first, need, None).select("id"))
        if method == "quota":
            t = R.thin_hub(g, free, self.hub, rate, method, self.seed, self.pinned, self.deg)
            at = t.select("src", "dst", F.lit(True).alias("thin")).distinct()
            e = self.live.join(at, ["src", "dst"], "left").withColumn("lost", F.coalesce("thin", F.lit(False)))
        else:
            hubs = self.keep(R.hubs_of(g, free, self.hub, self.seed, self.pinned, self.deg))
            e = R.thinned(self.live.join(hubs, "dst", "left"), rate, self.seed)
            if self.pinned is not None:
                pins = self.pinned.select("src", "dst", F.lit(True).alias("pin")).distinct()
                e = e.join(pins, ["src", "dst"], "left").withColumn("lost", F.col("lost") & F.col("pin").isNull())
        if self.guard is not None:
            ids = [r["id"] for r in self.guard.collect()]  # the caller's own few
            e = e.withColumn("lost", F.col("lost") & ~F.col("src").isin(ids) & ~F.col("dst").isin(ids))
        self._go(e.select("src", "dst", "w", "lost"))
        e6 = self.lost[-1].groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("saved")).select(R.priority(6, F.col("v"), self.seed, self.order).alias("prio"), F.lit(6).cast("byte").alias("rule"), "v", "saved")
        self.edits = self.edits.unionByName(e6)

    def finish(self, drop_isolated: bool) -> ReducedGraph:
        fold = F.max if self.policy.fold == "max" else F.min
        better = F.greatest if self.policy.fold == "max" else F.least
        e2 = self.live.withColumn("is_new", F.lit(False))
        changed = self.spark.createDataFrame([], "src long, dst long")
        for lost in self.lost:
            changed = changed.union(lost)
        made = None
        if {3, 4, *R.USER_RULES} & set(self.rules) and self.count:
            made = cut(self.made.join(self.edits.select("prio", "rule"), "prio").select("prio", "rule", "v", "via", "src", "dst", "w", "w1", "w2"), "made")
            new = cut(made.groupBy("src", "dst").agg(fold("w").alias("nw")), "new")
            if new.limit(1).count():
                e2 = e2.join(new, ["src", "dst"], "left").select("src", "dst", better("w", "nw").alias("w"), "is_new")
                fresh = new.join(self.live.select("src", "dst"), ["src", "dst"], "left_anti")
                e2 = cut(e2.unionByName(fresh.select("src", "dst", F.col("nw").alias("w"), F.lit(True).alias("is_new"))), "reduced")
                changed = changed.union(new.select("src", "dst"))
        v2 = self.g.vertices.select("id")
        if self.count:
            v2 = v2.join(self.removed.select("id"), "id", "left_anti")
        if drop_isolated:
            v2 = v2.join(e2.select(F.explode(F.array("src", "dst")).alias("id")).distinct(), "id", "left_semi")
        if self.count or drop_isolated:
            v2 = cut(v2, "vertices")
        m2, n2 = e2.count(), v2.count()
        stats = {"n": self.n, "m": self.m, "n_reduced": n2, "m_reduced": m2, "requested_erp": self.budget.percent, "actual_erp": 100.0 * m2 / self.m if self.m else 100.0, "hub_threshold": self.hub, "seconds": time.time() - self.began}
        release(*self.kept)
        return ReducedGraph(v2, e2, self.removed, self.edits, stats, made, changed)


def reduce_graph(graph: Graph, budget: Budget = Budget(), *, rules=ALL_RULES, hub_threshold: int | str = 1000, interference: str = "edge", order: str = "rule", chain: str = "single", protect: list[int] = (), policy: W.WeightPolicy = W.unit, seed: int = 42, rounds: int | None = None, passes: int = 1, per_vertex: str = "one", thin: str = "bernoulli", thin_rate: float = 0.5, drop_isolated: bool = False, aggressive: bool = True) -> ReducedGraph:
    """Shrink ``graph`` to ``budget`` with the given rules; see the README for every option.

    hub_threshold 'auto' is the 99th percentile of in-degrees; chain 'whole' bypasses a run of relays at once; protected
    vertices are in no edit; ``passes`` repeats the reduction on its own result. Rules 5 and 6 run only if the budget is
    not met without them; under a count of edits rule 6 thins each hub by ``thin_rate``.
    """
    began = time.time()
    plain = graph.directed and interference == "edge" and chain == "single" and not set(R.USER_RULES) & set(rules) and per_vertex in ("one", "sample") and W.POLICIES.get(policy.name) is policy
    out = _in_one_task(graph, budget, began, rules=sorted(set(rules)), hub=hub_threshold, order=order, protect=[*protect], policy=policy.name, fold=policy.fold, seed=seed, rounds=rounds, per_vertex=per_vertex, thin=thin, rate=thin_rate, drop_isolated=drop_isolated, aggressive=aggressive) if plain else None
    out = out or _by_jobs(graph, budget, rules, hub_threshold, interference, order, chain, protect, policy, seed, rounds, per_vertex, thin, thin_rate, drop_isolated, aggressive)
    m, m2 = out.stats["m"], out.stats["m_reduced"]
    if passes == 1 or not 0 < m2 < m or budget.count is not None:
        return out
    rest = Budget() if budget.percent is None else Budget(percent=budget.percent * m / m2) if budget.percent * m / m2 < 100 else None
    if rest is None:
        return out
    nxt = reduce_graph(out.graph(graph.directed), rest, rules=rules, hub_threshold=hub_threshold, interference=interference, order=order, chain=chain, protect=protect, policy=policy, seed=seed + 1, rounds=rounds, passes=passes - 1, per_vertex=per_vertex, thin=thin, drop_isolated=drop_isolated, aggressive=aggressive)
    known = graph.edges.select("src", "dst").withColumn("__old", F.lit(True))
    e3 = nxt.edges.drop("is_new").join(known, ["src", "dst"], "left").select("src", "dst", "w", F.col("__old").isNull().alias("is_new"))
    stats = out.stats | {"m_reduced": nxt.stats["m_reduced"], "n_reduced": nxt.stats["n_reduced"], "actual_erp": 100.0 * nxt.stats["m_reduced"] / m, "seconds": time.time() - began}
    return ReducedGraph(nxt.vertices, e3, out.removed.unionByName(nxt.removed), out.edits.unionByName(nxt.edits), stats)


def _in_one_task(graph: Graph, budget: Budget, began: float, **options) -> ReducedGraph | None:
    """The same reduction in one task, for few arcs; None if there are more, or nothing at all."""
    if graph.edges.count() > superstep.LOCAL_ARCS:
        return None
    options |= {"percent": budget.percent, "count": budget.count, "wedges": G.DETOUR_WEDGES}
    done = cut(local_reduce.reduced(graph, options), "reduction")
    part = lambda name, *c: done.where(F.col("part") == local_reduce.PARTS[name]).select(*c)
    row = part("facts", "more.facts").first()
    facts = json.loads(row["facts"]) if row else {}
    if not facts:
        release(done)
        return None
    m, m2 = facts["m"], facts["m2"]
    stats = {"n": facts["n"], "m": m, "n_reduced": facts["n2"], "m_reduced": m2, "requested_erp": budget.percent, "actual_erp": 100.0 * m2 / m if m else 100.0, "hub_threshold": facts["hub"], "seconds": time.time() - began}
    v = F.col("more.id").alias("v")
    made = part("made", "more.prio", "more.rule", v, "more.via", "src", "dst", "w", "more.w1", "more.w2") if facts["made"] else None
    removed = part("removed", "more.id", "more.rule", F.col("more.via").alias("rep"))
    edits = part("edit", "more.prio", "more.rule", v, "more.saved")
    return ReducedGraph(part("vertex", "more.id"), part("edge", "src", "dst", "w", "is_new"), removed, edits, stats, made, part("changed", "src", "dst"))


def _by_jobs(graph: Graph, budget: Budget, rules, hub_threshold, interference: str, order: str, chain: str, protect, policy: W.WeightPolicy, seed: int, rounds: int | None, per_vertex: str, thin: str, thin_rate: float, drop_isolated: bool, aggressive: bool) -> ReducedGraph:
    r = _Reduction(graph, budget, rules, hub_threshold, order, protect, policy, seed, rounds)
    if interference == "vertex" or set(R.USER_RULES) & set(rules):
        if not graph.directed or chain == "whole":
            raise ValueError("claims edge by edge are for directed graphs and single relays")
        r.first_stage_by_claims(interference)
    elif {1, 2, 3, 4} & set(rules):
        r.first_stage(chain)
    if aggressive and 5 in rules and _rest(budget, r.m, r.saved, r.count):
        r.shortcuts(interference, per_vertex)
    if aggressive and 6 in rules and _rest(budget, r.m, r.saved, r.count):
        r.thin(thin, thin_rate)
    return r.finish(drop_isolated)


def _sampled(graph: Graph, keep: DataFrame, percent: float, began: float) -> ReducedGraph:
    e2 = cut(keep.select("src", "dst", "w", F.lit(False).alias("is_new")), "reduced")
    spark, m, m2, n = graph.edges.sparkSession, graph.edges.count(), e2.count(), graph.vertices.count()
    stats = {"n": n, "m": m, "n_reduced": n, "m_reduced": m2, "requested_erp": percent, "actual_erp": 100.0 * m2 / m if m else 100.0, "hub_threshold": None, "seconds": time.time() - began}
    return ReducedGraph(graph.vertices.select("id"), e2, spark.createDataFrame([], "id long, rule byte, rep long"), spark.createDataFrame([], EDIT), stats)


def reduce_random(graph: Graph, percent: float, seed: int = 42) -> ReducedGraph:
    """A baseline that keeps a uniform share of edges, whatever the structure."""
    share = F.conv(F.substring(R.edge_hash(seed), 1, 8), 16, 10).cast("double") / float(1 << 32)
    return _sampled(graph, graph.edges.where(share < percent / 100), percent, time.time())


def coarsen_matching(graph: Graph, policy: W.WeightPolicy = W.unit, seed: int = 42) -> ReducedGraph:
    """A baseline that contracts a matching, one level of multilevel coarsening.

    Every vertex names its neighbour by an edge of least hash; two that name each other are merged into the lesser, and
    edges of the greater are redirected, as feeders' are to their hub.
    """
    began = time.time()
    spark = graph.edges.sparkSession
    a, b = F.least("src", "dst"), F.greatest("src", "dst")
    pairs = graph.edges.select(a.alias("a"), b.alias("b")).distinct()
    h = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("a").cast("string"), F.col("b").cast("string")))
    ends = pairs.select(F.explode(F.array("a", "b")).alias("x"), F.struct(h.alias("h"), "a", "b").alias("e"))
    named = ends.groupBy("x").agg(F.min("e").alias("e"))
    match = cut(named.groupBy("e").agg(F.count("*").alias("k")).where("k = 2").select(F.col("e.b").alias("member"), F.col("e.a").alias("hub")), "match")
    of = lambda c: match.select(F.col("member").alias(c), F.col("hub").alias(f"to_{c}"))
    moved = graph.edges.join(of("src"), "src", "left").join(of("dst"), "dst", "left")
    via_in = F.col("to_dst").isNotNull() | F.col("to_src").isNotNull()
    w = F.when(via_in, policy.fresh(F.col("w"))).otherwise(F.col("w"))
    e = moved.select(F.coalesce("to_src", "src").alias("src"), F.coalesce("to_dst", "dst").alias("dst"), w.alias("w"), via_in.alias("is_new")).where("src <> dst")
    fold = F.max if policy.fold == "max" else F.min
    e2 = cut(e.groupBy("src", "dst").agg(fold("w").alias("w"), F.bool_and("is_new").alias("is_new")), "reduced")
    v2 = cut(graph.vertices.select("id").join(match.select(F.col("member").alias("id")), "id", "left_anti"), "vertices")
    removed = match.select(F.col("member").alias("id"), F.lit(4).cast("byte").alias("rule"), F.col("hub").alias("rep"))
    m, m2, n, n2 = graph.edges.count(), e2.count(), graph.vertices.count(), v2.count()
    stats = {"n": n, "m": m, "n_reduced": n2, "m_reduced": m2, "requested_erp": None, "actual_erp": 100.0 * m2 / m if m else 100.0, "hub_threshold": None, "seconds": time.time() - began}
    return ReducedGraph(v2, e2, removed, spark.createDataFrame([], EDIT), stats)
