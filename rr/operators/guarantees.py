"""What a reduction may and does change: the matrix of structural properties, and checks on actual reductions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rr.operators import superstep
from rr.operators.components import star_components
from rr.operators.reduce import ReducedGraph
from rr.operators.rules import USER_RULES
from rr.plans.graph import Graph
from rr.plans.lineage import cut, release

PROPERTIES = ["V-ADD", "V-SUB", "E-ADD", "E-SUB", "C-MERGE", "C-SPLIT"]
# Verdicts of rules 1-6 in the order of PROPERTIES.
MATRIX = {
    1: ["no", "yes", "no", "yes", "no", "maybe"],
    2: ["no", "yes", "no", "yes", "no", "maybe"],
    3: ["no", "yes", "yes", "yes", "no", "no"],
    4: ["no", "yes", "yes", "yes", "no", "no"],
    5: ["no", "no", "no", "yes", "no", "no"],
    6: ["no", "no", "no", "yes", "no", "maybe"],
}


def table(spark: SparkSession) -> DataFrame:
    """rule, property, verdict."""
    return spark.createDataFrame([(r, p, v) for r, row in MATRIX.items() for p, v in zip(PROPERTIES, row)], "rule int, property string, verdict string")


def composed(rules) -> dict[str, str]:
    """Verdicts of a run of several rules, a user's own among them: no only if none allows it; certain if one is."""
    out = {}
    for i, p in enumerate(PROPERTIES):
        got = {MATRIX[r][i] if r in MATRIX else USER_RULES[r][2][i] for r in rules}
        out[p] = "yes" if "yes" in got else "maybe" if "maybe" in got else "no"
    return out


def _components(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    found = star_components(edges, "src", "dst", few=superstep.LOCAL_ARCS)
    return vertices.select("id").join(found, "id", "left").select("id", F.coalesce("component", "id").alias("c"))


def observe(graph: Graph, reduced: ReducedGraph) -> DataFrame:
    """property, occurred for each of the six."""
    v, v2, e, e2 = graph.vertices.select("id"), reduced.vertices.select("id"), graph.edges.select("src", "dst"), reduced.edges.select("src", "dst")

    def changes(old: DataFrame, new: DataFrame) -> list[bool]:
        """Whether rows came, and whether rows went."""
        sides = old.withColumn("t", F.lit(1)).union(new.withColumn("t", F.lit(2))).groupBy(*old.columns).agg(F.min("t").alias("low"), F.max("t").alias("high"))
        return list(sides.agg(F.coalesce(F.bool_or(F.col("low") == 2), F.lit(False)), F.coalesce(F.bool_or(F.col("high") == 1), F.lit(False))).first())

    before, after = _components(v, e), _components(v2, e2).withColumnRenamed("c", "c2")
    pairs = before.join(after, "id").select("c", "c2").distinct()
    met, old, new = pairs.agg(F.count("*"), F.countDistinct("c"), F.countDistinct("c2")).first()
    facts = [*changes(v, v2), *changes(e, e2), met > new, met > old]
    return graph.edges.sparkSession.createDataFrame(list(zip(PROPERTIES, facts)), "property string, occurred boolean")


def weights_broken(reduced: ReducedGraph, policy) -> int:
    """Created edges whose weight isn't what the policy makes of the edges they stand for (Q7)."""
    w = F.when(F.col("rule") == 3, policy.relay(F.col("w1"), F.col("w2"))).when(F.col("w2").isNotNull(), policy.moved(F.col("w1"), F.col("w2"))).otherwise(policy.fresh(F.col("w1")))
    return reduced.made.where(~F.col("w").eqNullSafe(w)).count()


def reachable_pairs(edges: DataFrame) -> DataFrame:
    """a, b for every pair of different vertices joined by a path, by doubling (Q8); for small graphs."""
    pairs = cut(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).distinct(), "pairs")
    n = pairs.count()
    while True:
        on = pairs.select("a", F.col("b").alias("c")).join(pairs.select(F.col("a").alias("c"), "b"), "c").select("a", "b")
        longer = cut(pairs.union(on).distinct(), "pairs")
        release(pairs)
        pairs, before, n = longer, n, longer.count()
        if n == before:
            return pairs.where("a <> b")


SOURCES = 4096  # vertices whose paths one task follows


def _reached(src, dst, start):
    """Bits of sources (rows: vertices) that a path of one edge or more leads from; edges ascend by dst, ``start`` has each
    source's own bit."""
    import numpy as np

    got, news = np.zeros_like(start), start
    while True:
        on = news.any(1)[src]
        if not on.any():
            return got
        at, first = np.unique(dst[on], return_index=True)
        come = np.bitwise_or.reduceat(news[src[on]], first, axis=0) & ~got[at]
        got[at] |= come
        news = np.zeros_like(start)
        news[at] = come


def parted(before: Graph, after: DataFrame) -> DataFrame:
    """pairs: of different vertices that a path joins in a graph; lost: those that no path over the edges ``after`` joins (Q8).

    Pairs are counted, never laid out. Sources are dealt into blocks; a task has the edges of both graphs and follows
    the paths from its block, 512 sources at a time, a bit for each, so its memory is the edges and 64 bytes a vertex.
    """
    import numpy as np
    import pyarrow as pa

    v = before.vertices.select("id")
    blocks = max(1, -(-v.count() // SOURCES))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block")
    dealt = v.select(F.pmod(F.xxhash64("id"), F.lit(blocks)).alias("block"), "id")
    edges = before.edges.select("src", "dst", F.lit(True).alias("old")).union(after.select("src", "dst", F.lit(False).alias("old"))).select(every, "src", "dst", "old")

    def count(sources: pa.Table, both: pa.Table) -> pa.Table:
        src, dst, old, own = (t.column(c).to_numpy() for t, c in ((both, "src"), (both, "dst"), (both, "old"), (sources, "id")))
        ids = np.unique(np.concatenate([src, dst, own]))
        graphs = []
        for side in (old, ~old):
            a, b = np.searchsorted(ids, src[side]), np.searchsorted(ids, dst[side])
            order = np.argsort(b, kind="stable")
            graphs.append((a[order], b[order]))
        pairs = lost = 0
        own = np.searchsorted(ids, own)
        for at in range(0, len(own), 512):
            some = own[at : at + 512]
            k = np.arange(len(some))
            start = np.zeros((len(ids), 8), np.uint64)
            start[some, k >> 6] = np.uint64(1) << (k & 63).astype(np.uint64)
            x, y = (_reached(a, b, start) & ~start for a, b in graphs)
            pairs += int(np.bitwise_count(x).sum())
            lost += int(np.bitwise_count(x & ~y).sum())
        return pa.table({"pairs": pa.array([pairs], pa.int64()), "lost": pa.array([lost], pa.int64())})

    found = dealt.groupBy("block").cogroup(edges.groupBy("block")).applyInArrow(count, "pairs long, lost long")
    return found.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("pairs", "lost")))


def bounds_hold(full: DataFrame, small: DataFrame, at_least: bool = True) -> bool:
    """Whether values of the reduced graph are on the safe side of the full graph's (Q9)."""
    j = small.select("id", F.col("val").alias("a")).join(full.select("id", F.col("val").alias("b")), "id")
    return j.where("a < b" if at_least else "a > b").limit(1).count() == 0
