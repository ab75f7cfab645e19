"""Choosing proposals that do not interfere, in parallel, as a sequential scan in priority order would.

Per round and per claimed edge the least undecided priority of each mode is found; a proposal wins if nothing that
conflicts with it on any of its edges is before it; rivals of winners die; the rest go on. The result is the
lexicographically first independent set, after an expected logarithmic number of rounds.

Two forms give the same choice. ``choose`` serves rules 1-4 under edge interference: an application claims all edges
at the vertices that it owns (itself, its whole chain, or the feeders of its hub), so claims never have to be laid out
edge by edge; a round is two passes over the arcs with a number or two for each vertex, however many hubs a feeder
has. ``arbitrate`` takes any claims, with pinned edges, and serves rule 5, user rules and vertex interference. Both make
all rounds in one task (``local``) where arcs or claims are few.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from rr.operators import local, superstep
from rr.operators.rules import Proposals
from rr.plans.graph import undirected
from rr.plans.lineage import cut, release


def _on_vertices(claims: DataFrame) -> DataFrame:
    """Claims moved to the ends of edges (strict reading); the strongest mode of each end is kept."""
    ends = claims.select("prio", "mode", F.explode(F.array("src", "dst")).alias("x"))
    return ends.groupBy("prio", F.col("x").alias("src"), F.col("x").alias("dst")).agg(F.when(F.max(F.col("mode") == "X"), "X").when(F.max(F.col("mode") == "S"), "S").otherwise("D").alias("mode"))


def arbitrate(p: Proposals, interference: str = "edge", rounds: int | None = None) -> DataFrame:
    """prio of the winners. ``rounds=1`` is the cheap conservative variant.

    D and D, or S and S, on one edge go together; every other pair on an edge conflicts.
    """
    claims = _on_vertices(p.claims) if interference == "vertex" else p.claims.select("prio", "src", "dst", "mode").distinct()
    open_ = cut(claims, "claims")
    won = cut(p.edits.select("prio").join(claims.select("prio").distinct(), "prio", "left_anti"), "won")  # nothing claimed, nothing in the way
    wins = [won]
    done = 0
    left = open_.count()
    if left <= superstep.LOCAL_ARCS:
        return won.union(cut(local.arbitrate(open_, rounds), "won")) if left else won
    while open_.limit(1).count() and (rounds is None or done < rounds):
        least = lambda m: F.min(F.when(F.col("mode") == m, F.col("prio")))
        per_edge = open_.groupBy("src", "dst").agg(least("D").alias("d"), least("X").alias("x"), least("S").alias("s"))
        before = lambda c: F.coalesce(F.col(c) < F.col("prio"), F.lit(False))
        rival = F.when(F.col("mode") == "D", before("x") | before("s")).when(F.col("mode") == "S", before("x") | before("d")).otherwise(before("d") | before("x") | before("s"))
        judged = open_.join(per_edge, ["src", "dst"]).groupBy("prio").agg(F.bool_or(rival).alias("blocked"))
        winners = cut(judged.where("not blocked").select("prio"), "won")
        held = open_.join(winners, "prio", "left_semi").groupBy("src", "dst").agg(*(F.bool_or(F.col("mode") == m).alias(f"has{m}") for m in "DXS"))
        clash = F.when(F.col("mode") == "D", F.col("hasX") | F.col("hasS")).when(F.col("mode") == "S", F.col("hasX") | F.col("hasD")).otherwise(F.lit(True))
        dead = open_.join(held, ["src", "dst"]).where(clash).select("prio").union(winners).distinct()
        rest = cut(open_.join(dead, "prio", "left_anti"), "claims")
        release(open_)
        open_ = rest
        wins.append(winners)
        done += 1
    out = wins[0]
    for w in wins[1:]:
        out = out.union(w)
    return out


def choose(edges: DataFrame, own: DataFrame, rounds: int | None = None, m: int | None = None) -> DataFrame:
    """v, rule, rank of the winners among applications that claim every edge at the vertices they own.

    own(x, v, rule, rank, mode): vertex x belongs to application v. Mode D (pure drops) goes together with D on one
    edge; X goes with nothing. Equal ranks fall to the lesser v. m: how many edges there are, if known.
    """
    if m is not None and m <= superstep.LOCAL_ARCS:
        return local.choose(edges, own, rounds)
    arcs = undirected(edges.select("src", "dst"))
    is_d, rank, v = F.col("mode") == "D", F.col("rank"), F.col("v")
    less = lambda *c: F.coalesce((F.least(*c) if len(c) > 1 else c[0]) < rank, F.lit(False))

    def around(marks: DataFrame, at: DataFrame, **facts) -> DataFrame:
        """What neighbours' marks come to at some vertices x."""
        sent = arcs.join(marks.withColumnRenamed("x", "src"), "src").join(at.select(F.col("x").alias("dst")).distinct(), "dst", "left_semi")
        return sent.groupBy(F.col("dst").alias("x")).agg(*(f.alias(k) for k, f in facts.items()))

    def written(df: DataFrame, name: str) -> tuple[DataFrame, int]:
        seen = Observation()
        out = cut(df.observe(seen, F.count(F.lit(1)).alias("n")), name)
        return out, seen.get["n"]

    open_, left = written(own.select("x", "v", "rule", "rank", "mode"), "claims")
    won: list[DataFrame] = []
    done = 0
    while left and (rounds is None or done < rounds):
        marks = cut(open_.groupBy("x").agg(F.min(F.when(is_d, rank)).alias("d"), F.min(F.when(~is_d, rank)).alias("e")), "marks")
        # whoever is blocked at a vertex of its own need not look around
        here = open_.join(marks, "x").withColumn("blocked", F.when(is_d, less(F.col("e"))).otherwise(less(F.col("d"), F.col("e"))))
        live = cut(open_.join(here.groupBy("v").agg(F.bool_or("blocked").alias("blocked")).where("not blocked").select("v"), "v", "left_semi"), "live")
        near = around(marks, live, nd=F.min("d"), ne=F.min("e"))
        judged = live.join(near, "x", "left").withColumn("blocked", F.when(is_d, less(F.col("ne"))).otherwise(less(F.col("nd"), F.col("ne"))))
        winners = cut(judged.groupBy("v", "rule", "rank").agg(F.bool_or("blocked").alias("blocked")).where("not blocked").drop("blocked"), "winners")
        mine = live.join(winners.select("v"), "v", "left_semi")
        taken = cut(mine.groupBy("x").agg(F.min(F.when(is_d, v)).alias("d"), F.min(F.when(~is_d, v)).alias("lo"), F.max(F.when(~is_d, v)).alias("hi")), "taken")
        near = around(taken, open_, nd=F.min("d"), nlo=F.min("lo"), nhi=F.max("hi"))
        lo, hi, drop = F.least("lo", "nlo"), F.greatest("hi", "nhi"), F.least("d", "nd")
        # a foe is another application that won; winners have one only where ranks are equal
        foe = F.when(is_d, lo).otherwise(F.coalesce(drop, F.when(lo != v, lo), F.when(hi != v, hi)))
        fate = open_.join(taken, "x", "left").join(near, "x", "left").groupBy("v").agg(F.min(foe).alias("foe"))
        fate = cut(fate.join(winners.select("v", F.lit(True).alias("won")), "v", "left").withColumn("won", F.coalesce("won", F.lit(False))), "fate")
        won.append(winners.join(fate.where("won and (foe is null or foe > v)").select("v"), "v", "left_semi"))
        done += 1
        if rounds is None or done < rounds:
            rest, left = written(open_.join(fate.where("not won and foe is null").select("v"), "v", "left_semi"), "claims")
            release(open_, marks, live, taken)
            open_ = rest
    out = own.select("v", "rule", "rank").limit(0)
    for w in won:
        out = out.union(w)
    return out
