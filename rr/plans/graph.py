"""The graph model: two DataFrames with fixed schemas, and the plans every other part is built from."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, ByteType, DoubleType, IntegerType, LongType, StringType, StructField, StructType

VERTEX = StructType([StructField("id", LongType(), False), StructField("label", StringType()), StructField("kind", StringType())])
EDGE = StructType([StructField("src", LongType(), False), StructField("dst", LongType(), False), StructField("w", DoubleType(), False)])
VALUES = StructType([StructField("id", LongType(), False), StructField("val", DoubleType())])
EDITS = StructType([StructField("prio", StringType()), StructField("rule", ByteType()), StructField("v", LongType()), StructField("saved", LongType())])
CLAIMS = StructType([StructField("prio", StringType()), StructField("src", LongType()), StructField("dst", LongType()), StructField("mode", StringType())])
TRACE = StructType([StructField("phase", StringType()), StructField("step", IntegerType()), StructField("frontier", LongType()), StructField("updated", LongType()), StructField("edges_read", LongType()), StructField("ms", LongType())])
UNIFIED = StructType([StructField("src", LongType()), StructField("dst", LongType()), StructField("w_full", DoubleType()), StructField("w_red", DoubleType()), StructField("in_full", BooleanType()), StructField("in_red", BooleanType())])

FOLDS = {"min": F.min, "max": F.max, "sum": F.sum, "first": F.min}


@dataclass(frozen=True)
class Graph:
    """vertices(id, ...) and edges(src, dst, w); an undirected graph stores each edge once and reads both arcs."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = True

    @staticmethod
    def of(edges: DataFrame, vertices: DataFrame | None = None, *, fold: str | None = "min", directed: bool = True) -> Graph:
        """Canonical edges, folded; vertices are the ends of edges and any given ones."""
        e = canonical(edges)
        if fold:
            e = dedupe(e, fold)
        ends = e.select(F.col("src").alias("id")).union(e.select(F.col("dst").alias("id")))
        if vertices is not None:
            ends = ends.union(vertices.select(F.col("id").cast("long")))
        return Graph(ends.where("id is not null").distinct(), e, directed)

    def persist(self) -> Graph:
        return replace(self, vertices=self.vertices.persist(), edges=self.edges.persist())

    def unpersist(self) -> None:
        self.vertices.unpersist()
        self.edges.unpersist()

    def arcs(self, both: bool = False) -> DataFrame:
        """Edges as arcs; in both directions if asked for or undirected."""
        return undirected(self.edges) if both or not self.directed else self.edges


def canonical(df: DataFrame) -> DataFrame:
    """src, dst, w without null ends and self-loops; a missing weight column or a null weight is 1."""
    w = F.coalesce(F.col("w").cast("double"), F.lit(1.0)) if "w" in df.columns else F.lit(1.0)
    return df.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), w.alias("w")).where("src is not null and dst is not null and src <> dst")


def dedupe(edges: DataFrame, fold: str = "min") -> DataFrame:
    """One edge a pair; its weight is folded by min, max, sum, or first (the least, to be definite)."""
    return edges.groupBy("src", "dst").agg(FOLDS[fold]("w").alias("w"))


def ordered(g: Graph, fold: str = "min") -> Graph:
    """An undirected graph with every edge once, its lesser end first; a directed one as it is."""
    if g.directed:
        return g
    e = g.edges.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w")
    return replace(g, edges=dedupe(canonical(e), fold))


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *[c for c in edges.columns if c not in ("src", "dst")])


def undirected(edges: DataFrame) -> DataFrame:
    """Both arcs of every edge."""
    return edges.unionByName(reverse(edges))


def degrees(g: Graph) -> DataFrame:
    """id, ind, outd of every vertex: one shuffle of partial counts over both ends."""
    ends = g.edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o")), F.struct(F.col("dst").alias("id"), F.lit(1).alias("i"), F.lit(0).alias("o")))).alias("e"))
    counted = ends.groupBy("e.id").agg(F.sum("e.i").alias("ind"), F.sum("e.o").alias("outd"))
    return g.vertices.select("id").join(counted, "id", "left").select("id", F.coalesce("ind", F.lit(0)).alias("ind"), F.coalesce("outd", F.lit(0)).alias("outd"))


def degree_histogram(g: Graph) -> DataFrame:
    return degrees(g).groupBy("ind", "outd").agg(F.count("*").alias("n"))


def degree_threshold(g: Graph, p: float = 0.99) -> int:
    """The in-degree at share p, exact; stands for the published threshold on small graphs."""
    q = degrees(g).agg(F.percentile("ind", F.lit(p)).alias("q")).first()["q"]
    return int(q or 0)


def subgraph(g: Graph, edge: Column | None = None, vertex: Column | None = None) -> Graph:
    """Edges that meet a predicate between vertices that meet another."""
    v = g.vertices if vertex is None else g.vertices.where(vertex)
    e = g.edges if edge is None else g.edges.where(edge)
    if vertex is not None:
        ids = v.select("id")
        e = e.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return replace(g, vertices=v, edges=e.select("src", "dst", "w"))


def induced(g: Graph, ids: DataFrame) -> Graph:
    """The subgraph between given ids."""
    keep = g.vertices.join(ids.select("id"), "id", "left_semi")
    e = g.edges.join(ids.select(F.col("id").alias("src")), "src", "left_semi").join(ids.select(F.col("id").alias("dst")), "dst", "left_semi")
    return replace(g, vertices=keep, edges=e.select("src", "dst", "w"))


def dangling(g: Graph) -> DataFrame:
    """Vertices without out-edges."""
    return g.vertices.join(g.edges.select(F.col("src").alias("id")), "id", "left_anti")


def pick_source(g: Graph) -> int:
    """The vertex of greatest out-degree, least id among equals."""
    row = g.edges.groupBy("src").count().orderBy(F.desc("count"), "src").first()
    return row["src"] if row else 0


def khop(g: Graph, ids: DataFrame, k: int) -> DataFrame:
    """id, hops of every vertex within k steps of given ids."""
    seen = ids.select("id", F.lit(0).alias("hops"))
    for i in range(1, k + 1):
        front = seen.where(F.col("hops") == i - 1)
        nxt = g.arcs().join(front.select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id")).distinct()
        seen = seen.union(nxt.join(seen, "id", "left_anti").withColumn("hops", F.lit(i)))
    return seen


def two_hop(g: Graph, strategy: str = "merge") -> DataFrame:
    """a, b, c and summed weight of all two-edge paths; the join is forced to a strategy."""
    x = g.edges.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("w").alias("w1"))
    y = g.edges.select(F.col("src").alias("b"), F.col("dst").alias("c"), F.col("w").alias("w2")).hint(strategy)
    return x.join(y, "b").where("a <> c").select("a", "b", "c", (F.col("w1") + F.col("w2")).alias("w"))


DETOUR_ARCS, DETOUR_WEDGES = 2_000_000, 200_000_000  # up to as many arcs and squares of degrees, ``detours`` are looked up in arrays
DETOUR_TASKS = 8


def _detours_of_few(edges: DataFrame) -> DataFrame:
    """``detours`` of distinct edges, of which every task has all."""
    import numpy as np
    import pyarrow as pa

    def find(t: pa.Table) -> pa.Table:
        part, src, dst = t.column("part")[0].as_py(), t.column("src").to_numpy(), t.column("dst").to_numpy()
        ids, ends = np.unique(np.r_[src, dst], return_inverse=True)
        order = np.argsort(np.bincount(ends), kind="stable")  # by degree, then id
        ids, place = ids[order], np.empty(len(ids), np.int64)
        place[order] = np.arange(len(ids))
        n, m = len(ids), len(src)
        src, dst = place[ends[:m]], place[ends[m:]]
        there = np.sort(src * n + dst)
        mine = np.minimum(src, dst) % DETOUR_TASKS == part
        up, down = mine & (src < dst), mine & (dst < src)
        into, out = (dst[down], src[down]), (src[up], dst[up])  # the lesser end of an arc, the other end
        found = []
        for (c, x), (k, y), ask, name in ((into, out, lambda x, y, c: (x, y), "vwu"), (out, out, lambda x, y, c: (x, y), "uwv"), (into, into, lambda x, y, c: (y, x), "uvw")):
            by = np.argsort(k, kind="stable")
            k, y = k[by], y[by]
            low, high = np.searchsorted(k, c), np.searchsorted(k, c, "right")
            cuts = np.r_[0, np.flatnonzero(np.diff(np.cumsum(high - low) // 2_000_000)) + 1, len(c)]
            for i, j in zip(cuts[:-1], cuts[1:]):
                size = (high - low)[i:j]
                at = np.repeat(np.arange(i, j), size)
                b = y[np.arange(len(at)) - np.repeat(np.cumsum(size) - size, size) + low[at]]
                a, b, z = x[at], b, c[at]
                p, q = ask(a, b, z)
                spot = np.minimum(np.searchsorted(there, p * n + q), m - 1)
                hit = (a != b) & (there[spot] == p * n + q)
                ends = dict(zip(name, (a[hit], b[hit], z[hit])))
                found.append(pa.table({e: pa.array(ids[ends[e]]) for e in "vuw"}))
        return pa.concat_tables(found)

    parts = F.explode(F.sequence(F.lit(0), F.lit(DETOUR_TASKS - 1))).alias("part")
    return edges.select(parts, "src", "dst").groupBy("part").applyInArrow(find, "v long, u long, w long")


def detours(edges: DataFrame) -> DataFrame:
    """v, u, w for every edge v->w with arcs v->u and u->w.

    Each such triangle is found at its end of least degree, so the wedges formed grow with m**1.5 at most. Where arcs and
    wedges are few, tasks have all arcs and a share of the vertices to look at.
    """
    e = edges.select("src", "dst").distinct()
    deg = e.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count("*").alias("d"))
    twice, squares = deg.agg(F.coalesce(F.sum("d"), F.lit(0)), F.coalesce(F.sum(F.col("d") * F.col("d")), F.lit(0))).first()
    if twice <= 2 * DETOUR_ARCS and squares <= DETOUR_WEDGES:
        return _detours_of_few(e)
    rank = lambda p: deg.select(F.col("id").alias(p), F.struct("d", "id").alias(f"r{p}"))
    e = e.join(rank("src"), "src").join(rank("dst"), "dst")
    up, down = e.where("rsrc < rdst"), e.where("rdst < rsrc")  # arcs out of, and into, their lesser end
    flat = e.select(F.col("src").alias("x"), F.col("dst").alias("y"))
    pick = lambda df, a, b: df.select(F.col("src").alias(a), F.col("dst").alias(b))
    at_u = pick(down, "v", "u").join(pick(up, "u", "w"), "u").where("v <> w").join(flat, (F.col("v") == F.col("x")) & (F.col("w") == F.col("y")), "left_semi")
    at_v = pick(up, "v", "u").join(pick(up, "v", "w"), "v").where("u <> w").join(flat, (F.col("u") == F.col("x")) & (F.col("w") == F.col("y")), "left_semi")
    at_w = pick(down, "u", "w").join(pick(down, "v", "w"), "w").where("u <> v").join(flat, (F.col("v") == F.col("x")) & (F.col("u") == F.col("y")), "left_semi")
    return at_u.select("v", "u", "w").union(at_v.select("v", "u", "w")).union(at_w.select("v", "u", "w"))


def component_sizes(values: DataFrame) -> DataFrame:
    return values.groupBy("val").agg(F.count("*").alias("n"))


def register_views(g: Graph, prefix: str) -> None:
    """Temporary views <prefix>_vertices and <prefix>_edges for SQL users."""
    g.vertices.createOrReplaceTempView(f"{prefix}_vertices")
    g.edges.createOrReplaceTempView(f"{prefix}_edges")
