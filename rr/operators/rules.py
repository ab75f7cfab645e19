"""The six local rewrites as proposals: what each would read, drop and add, decided later by ``arbitration``.

Preconditions read the degrees of the original graph. A proposal is identified by its priority, a string that
orders all of them: the rule first (order='rule') and then a seeded hash of its vertex. ``rank`` is its beginning as a
number.

In an undirected graph, where each edge is stored once, a vertex with one edge is pruned like an origin, one with two
is bypassed like a relay, all neighbours of a hub are its feeders, and a shortcut is an edge whose ends share a neighbour.

``register_rule`` adds rules of a user's own, numbered from 7.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rr.plans.graph import Graph, degrees, detours, undirected
from rr.plans.lineage import cut, release

NAMES = {1: "prune_origin", 2: "prune_terminal", 3: "bypass_relay", 4: "absorb_feeders", 5: "cut_shortcut", 6: "thin_hub"}


@dataclass
class Proposals:
    """edits(prio, rule, v); claims(prio, src, dst, mode): D pure drop, X exclusive, S pinned; added(prio, src, dst, w)."""

    edits: DataFrame
    claims: DataFrame
    added: DataFrame | None = None

    def union(self, other: Proposals) -> Proposals:
        added = self.added if other.added is None else other.added if self.added is None else self.added.unionByName(other.added)
        return Proposals(self.edits.unionByName(other.edits), self.claims.unionByName(other.claims), added)


def priority(rule: int, v: Column, seed: int = 42, order: str = "rule") -> Column:
    head = F.lit(f"{rule}" if order == "rule" else "")
    return F.concat(head, F.md5(F.concat_ws(":", F.lit(str(seed)), v.cast("string"))), F.lit(":"), v.cast("string"), F.lit(f":{rule}"))


def priority_of(rule: Column, v: Column, seed: int = 42, order: str = "rule") -> Column:
    """``priority`` where the rule is a column."""
    head = rule.cast("int").cast("string") if order == "rule" else F.lit("")
    return F.concat(head, F.md5(F.concat_ws(":", F.lit(str(seed)), v.cast("string"))), F.lit(":"), v.cast("string"), F.lit(":"), rule.cast("int").cast("string"))


def rank(rule: Column, v: Column, seed: int = 42, order: str = "rule") -> Column:
    """The rule and the first 60 bits of the priority's hash as one number."""
    h = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), v.cast("string"))), 1, 15), 16, 10).cast("long")
    return F.shiftleft(rule.cast("long"), 60) + h if order == "rule" else h


#: Rules beyond the six: number to (name, proposals of a graph and its degrees, verdicts on the six properties).
USER_RULES: dict[int, tuple[str, Callable[[Graph, DataFrame, int, str], Proposals], list[str]]] = {}


def register_rule(name: str, propose: Callable[[Graph, DataFrame, int, str], Proposals], guarantees: list[str]) -> int:
    """Add a rule: ``propose(graph, degrees, number, order)`` gives edits(prio, rule, v) and claims(prio, src, dst, mode).

    Edges claimed in mode D or X are dropped if the proposal wins, S only pins; created edges come from ``Proposals.added``.
    ``guarantees`` are the verdicts on the structural properties, in the matrix's order. Returns the rule's number.
    """
    number = 7 + len(USER_RULES)
    USER_RULES[number] = (name, propose, guarantees)
    return number


def _propose(rule: int, vertices: DataFrame, seed: int, order: str) -> DataFrame:
    return vertices.select(priority(rule, F.col("id"), seed, order).alias("prio"), F.lit(rule).cast("byte").alias("rule"), F.col("id").alias("v"))


def first_match(g: Graph, rules, hub_threshold: int, deg: DataFrame | None = None) -> DataFrame:
    """id, rule, ind: the first of rules 1-4 whose precondition a vertex meets."""
    d = degrees(g) if deg is None else deg
    if g.directed:
        test = {1: (F.col("ind") == 0) & (F.col("outd") > 0), 2: (F.col("outd") == 0) & (F.col("ind") > 0), 3: (F.col("ind") == 1) & (F.col("outd") == 1), 4: F.col("ind") > hub_threshold}
    else:
        both = F.col("ind") + F.col("outd")
        test = {1: both == 1, 3: both == 2, 4: both > hub_threshold}
    pick = None
    for r in (x for x in (1, 2, 3, 4) if x in rules and x in test):
        pick = F.when(test[r], r) if pick is None else pick.when(test[r], r)
    return d.withColumn("rule", pick).where("rule is not null") if pick is not None else d.withColumn("rule", F.lit(None).cast("int")).limit(0)


def owners(g: Graph, matched: DataFrame, seed: int = 42, order: str = "rule", chains: DataFrame | None = None) -> DataFrame:
    """x, v, rule, rank, mode: the vertices whose edges each application claims.

    ``chains`` (x, v) makes one application of every whole run of relays.
    """
    alone = matched.where("rule in (1, 2, 3)" if chains is None else "rule in (1, 2)").select(F.col("id").alias("x"), F.col("id").alias("v"), "rule")
    fed = members_of(g, matched.where("rule = 4").select(F.col("id").alias("v"))).select(F.col("member").alias("x"), F.col("hub").alias("v"), F.lit(4).alias("rule"))
    out = alone.union(fed)
    if chains is not None:
        out = out.union(chains.select("x", "v", F.lit(3).alias("rule")))
    mode = F.when(F.col("rule") <= 2, "D").otherwise("X")
    return out.select("x", "v", "rule", rank(F.col("rule"), F.col("v"), seed, order).alias("rank"), mode.alias("mode"))


def prune_origin(g: Graph, matched: DataFrame, seed: int = 42, order: str = "rule") -> Proposals:
    """In-degree 0: drop the out-edges and the vertex."""
    e = _propose(1, matched.where("rule = 1"), seed, order)
    claims = e.join(g.edges.select(F.col("src").alias("v"), "dst"), "v").select("prio", F.col("v").alias("src"), "dst", F.lit("D").alias("mode"))
    return Proposals(e, claims)


def prune_terminal(g: Graph, matched: DataFrame, seed: int = 42, order: str = "rule") -> Proposals:
    """Out-degree 0: drop the in-edges and the vertex."""
    e = _propose(2, matched.where("rule = 2"), seed, order)
    claims = e.join(g.edges.select("src", F.col("dst").alias("v")), "v").select("prio", "src", F.col("v").alias("dst"), F.lit("D").alias("mode"))
    return Proposals(e, claims)


def bypass_relay(g: Graph, matched: DataFrame, seed: int = 42, order: str = "rule") -> Proposals:
    """One edge in, one out: replace both by an edge between their other ends."""
    e = _propose(3, matched.where("rule = 3"), seed, order)
    out = e.join(g.edges.select(F.col("src").alias("v"), "dst"), "v").select("prio", F.col("v").alias("src"), "dst")
    into = e.join(g.edges.select("src", F.col("dst").alias("v")), "v").select("prio", "src", F.col("v").alias("dst"))
    return Proposals(e, out.union(into).withColumn("mode", F.lit("X")))


def members_of(g: Graph, hubs: DataFrame) -> DataFrame:
    """hub, member for every in-neighbour of a hub (neighbour, if undirected); hubs(v, ...)."""
    return hubs.join(g.arcs().select(F.col("src").alias("member"), F.col("dst").alias("v")), "v").select(F.col("v").alias("hub"), "member", *[c for c in hubs.columns if c != "v"])


def absorb_feeders(g: Graph, matched: DataFrame, seed: int = 42, order: str = "rule") -> Proposals:
    """High in-degree: merge all in-neighbours into the vertex; reads every edge of theirs."""
    e = _propose(4, matched.where("rule = 4"), seed, order)
    m = members_of(g, e.select("v", "prio"))
    out = m.join(g.edges.select(F.col("src").alias("member"), "dst"), "member").select("prio", F.col("member").alias("src"), "dst")
    into = m.join(g.edges.select("src", F.col("dst").alias("member")), "member").select("prio", "src", F.col("member").alias("dst"))
    return Proposals(e, out.union(into).distinct().withColumn("mode", F.lit("X")))


STAGE1 = {1: prune_origin, 2: prune_terminal, 3: bypass_relay, 4: absorb_feeders}


def cut_shortcut(g: Graph, free: DataFrame, seed: int = 42, order: str = "rule", per_vertex: str = "one") -> Proposals:
    """Drop v->w where v->u->w exists, v and w being untouched (``free``: ids); both witness edges are pinned.

    per_vertex 'one' takes one edge a vertex, the first in a seeded order that has a detour, and claims both its ends;
    'sample' tries only the first edge of every vertex, which takes no more two-edge paths than there are edges; 'all'
    proposes every edge with a detour.
    """
    key = lambda *c: F.md5(F.concat_ws(":", F.lit(str(seed)), *(F.col(x).cast("string") for x in c)))
    e = g.edges.select("src", "dst")
    arcs = e if g.directed else undirected(e)
    ends = lambda df: df.join(free.select(F.col("id").alias("v")), "v", "left_semi").join(free.select(F.col("id").alias("w")), "w", "left_semi")
    stored = e.select(F.col("src").alias("v"), F.col("dst").alias("w"))
    if per_vertex == "sample":
        one = ends(stored).groupBy("v").agg(F.min(F.struct(key("v", "w").alias("k"), "w")).alias("b")).select("v", "b.w")
        out = arcs.select(F.col("src").alias("v"), F.col("dst").alias("u"))
        tri = one.join(out, "v").where("u <> w").join(arcs.select(F.col("src").alias("u"), F.col("dst").alias("w")), ["u", "w"], "left_semi")
    else:
        tri = detours(arcs)
        tri = ends(tri if g.directed else tri.join(stored, ["v", "w"], "left_semi"))
    witness = tri.groupBy("v", "w").agg(F.min(F.struct(key("v", "u", "w").alias("k"), "u")).alias("b")).select("v", "w", F.col("b.u").alias("u"))
    if per_vertex == "one":
        witness = witness.groupBy("v").agg(F.min(F.struct(key("v", "w").alias("k"), "w", "u")).alias("b")).select("v", "b.w", "b.u")
    head = "5" if order == "rule" else ""
    prio = F.concat(F.lit(head), key("v", "w"), F.lit(":"), F.col("v").cast("string"), F.lit(">"), F.col("w").cast("string"), F.lit(":5"))
    p = cut(witness.select(prio.alias("prio"), "v", "w", "u"), "witness")

    def claim(a: str, b: str, mode: str) -> Column:
        x, y = (F.col(a), F.col(b)) if g.directed or a == b else (F.least(a, b), F.greatest(a, b))
        return F.struct(x.alias("src"), y.alias("dst"), F.lit(mode).alias("mode"))

    own = [claim("v", "w", "X"), claim("v", "u", "S"), claim("u", "w", "S")]
    if per_vertex != "all":
        own += [claim("v", "v", "X"), claim("w", "w", "X")]
    claims = p.select("prio", F.explode(F.array(*own)).alias("c")).select("prio", "c.src", "c.dst", "c.mode")
    return Proposals(p.select("prio", F.lit(5).cast("byte").alias("rule"), "v"), claims)


def edge_hash(seed: int) -> Column:
    """A seeded hash of an edge's ends, the same in any engine."""
    return F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("src").cast("string"), F.col("dst").cast("string")))


def hubs_of(g: Graph, free: DataFrame | None, hub_threshold: int, seed: int = 42, pinned: DataFrame | None = None, deg: DataFrame | None = None) -> DataFrame:
    """dst, ind and stays: untouched hubs, and the source of the in-edge of greatest hash of each, which is never thinned."""
    ind = g.edges.groupBy("dst").agg(F.count("*").alias("ind")) if deg is None else deg.select(F.col("id").alias("dst"), "ind")
    ind = ind.where(F.col("ind") > hub_threshold)
    if free is not None:
        ind = ind.join(free.select(F.col("id").alias("dst")), "dst", "left_semi")
    e = g.edges.select("src", "dst").join(ind, "dst")
    if pinned is not None:
        e = e.join(pinned.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
    return e.groupBy("dst").agg(F.max("ind").alias("ind"), F.max(F.struct(edge_hash(seed).alias("h"), "src")).alias("k")).select("dst", "ind", F.col("k.src").alias("stays"))


def thinned(edges: DataFrame, rate: float, seed: int = 42) -> DataFrame:
    """``edges`` (src, dst, ..., ind and stays of a hub) with ``lost``: whether its hash falls under the rate."""
    share = F.conv(F.substring(edge_hash(seed), 1, 8), 16, 10).cast("double") / float(1 << 32)
    return edges.withColumn("lost", F.when(F.col("ind").isNotNull() & (F.col("src") != F.col("stays")), share < rate).otherwise(False))


def thin_hub(g: Graph, free: DataFrame, hub_threshold: int, rate: float, method: str = "bernoulli", seed: int = 42, pinned: DataFrame | None = None, deg: DataFrame | None = None) -> DataFrame:
    """src, dst of in-edges to drop at untouched hubs, in proportion to their in-degree; one edge always stays.

    'bernoulli' takes edges whose hash falls under the rate, which needs no sort; 'quota' takes exactly floor(rate *
    in-degree) by a seeded order, and sorts a hub's edges in one task. Pinned edges are left out. Edges of an
    undirected graph count at the end that they are stored with as dst.
    """
    from pyspark.sql import Window

    hubs = hubs_of(g, free, hub_threshold, seed, pinned, deg)
    e = g.edges.select("src", "dst").join(hubs, "dst")
    if pinned is not None:
        e = e.join(pinned.select("src", "dst").distinct(), ["src", "dst"], "left_anti")
    if method == "quota":
        nth = F.row_number().over(Window.partitionBy("dst").orderBy(edge_hash(seed), "src"))
        return e.withColumn("n", nth).where(F.col("n") <= F.least(F.floor(F.col("ind") * rate), F.col("ind") - 1)).select("src", "dst")
    return thinned(e, rate, seed).where("lost").select("src", "dst")


def relay_runs(g: Graph, relay: Callable[[Column, Column], Column] = lambda a, b: a + b) -> DataFrame:
    """x, tail, w, n, v for every relay x: where its run of relays ends, the weight from x to there by ``relay``, how
    many relays that takes, and the run's last relay. By pointer doubling; runs that close on themselves are left out."""
    ids = degrees(g).where("ind = 1 and outd = 1").select("id")
    e = g.edges.join(ids.select(F.col("id").alias("src")), "src", "left_semi").join(ids.select(F.col("id").alias("dst"), F.lit(True).alias("open")), "dst", "left")
    steps = cut(e.select("src", "dst", "w", F.lit(1).cast("long").alias("n"), F.coalesce("open", F.lit(False)).alias("open"), F.col("src").alias("last")), "runs")
    left = steps.where("open").count()
    while left:
        # steps double: a step into a relay is followed by that relay's own step
        nxt = steps.select(F.col("src").alias("dst"), F.struct("dst", "w", "n", "open", "last").alias("b"))
        on = F.col("b").isNotNull()
        doubled = steps.join(nxt, "dst", "left").select("src", F.when(on, F.col("b.dst")).otherwise(F.col("dst")).alias("dst"), F.when(on, relay(F.col("w"), F.col("b.w"))).otherwise(F.col("w")).alias("w"), (F.col("n") + F.coalesce("b.n", F.lit(0))).alias("n"), F.coalesce("b.open", F.lit(False)).alias("open"), F.coalesce("b.last", "last").alias("last"))
        doubled = cut(doubled, "runs")
        release(steps)
        steps = doubled
        now = steps.where("open").count()
        if now == left:  # only closed runs go on
            break
        left = now
    return steps.where("not open").select(F.col("src").alias("x"), F.col("dst").alias("tail"), "w", "n", F.col("last").alias("v"))


def relay_chains(g: Graph, relay: Callable[[Column, Column], Column] = lambda a, b: a + b) -> DataFrame:
    """head, tail, w, n, v of every maximal run of relay vertices (whole-chain form of rule 3).

    w combines the run's weights by ``relay``; n is how many relays it bypasses, v the last of them.
    """
    runs = relay_runs(g, relay)
    heads = g.edges.join(runs.select(F.col("x").alias("src")), "src", "left_anti")
    inside = runs.select(F.col("x").alias("dst"), "tail", F.col("w").alias("rest"), "n", "v")
    return heads.join(inside, "dst").select(F.col("src").alias("head"), "tail", relay(F.col("w"), F.col("rest")).alias("w"), "n", "v")
