"""Connected components by alternating star contractions, for link tables of any size.

Used by the ``accelerate`` form of the component program and wherever pairs must become groups. Each round
is two aggregations with map-side combine and two joins of narrow rows; rounds grow with the logarithm of
the longest path, not with its length.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.plans.lineage import cut, release


def _toward_least(half: DataFrame, add_self: bool) -> DataFrame:
    """half(u, v): for every u, tie the given neighbours to the least id among u and its neighbours."""
    least = half.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    tied = half.join(least, "u")
    if add_self:
        ties = tied.select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))
    else:
        ties = tied.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return ties.where("u <> v").distinct()


def _digest(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def _of_few(edges: DataFrame) -> DataFrame:
    """id, component of links(u, v) in one task: roots are tied to lesser ones, and paths to roots shortened."""
    import numpy as np
    import pyarrow as pa

    def task(t: pa.Table) -> pa.Table:
        u, v = t.column("u").to_numpy(), t.column("v").to_numpy()
        ids, ends = np.unique(np.r_[u, v], return_inverse=True)
        a, b, root = ends[: len(u)], ends[len(u) :], np.arange(len(ids))
        while len(a):
            np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
            while (up := root[root]).tobytes() != root.tobytes():
                root = up
            a, b = root[a], root[b]
            a, b = a[a != b], b[a != b]
        return pa.table({"id": pa.array(ids), "component": pa.array(ids[root])})

    return edges.select(F.lit(0).alias("at"), "u", "v").groupBy("at").applyInArrow(task, "id long, component long")


def star_components(links: DataFrame, left: str, right: str, max_rounds: int = 60, few: int = 0) -> DataFrame:
    """Columns ``id, component`` for every end of a link; component is the least id of the group.

    Links with a null end and links from a node to itself are left out; no links give an empty table.
    Up to ``few`` links of whole numbers are gone through in one task.
    """
    edges = links.select(F.greatest(left, right).alias("u"), F.least(left, right).alias("v"))
    edges = cut(edges.where("u is not null and v is not null and u <> v").distinct(), "links")
    # greatest/least skip nulls, which would turn a half-open link into a self link: those fall out above
    mark = _digest(edges)
    if mark[0] <= few:
        return _of_few(edges)
    for _ in range(max_rounds):
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _toward_least(both, add_self=False)
        down = large.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
        after = cut(_toward_least(down, add_self=True), "links")
        seen = _digest(after)
        release(edges)
        edges = after
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError("star contraction did not settle")
    roots = edges.select(F.col("v").alias("id")).distinct()
    return edges.select(F.col("u").alias("id"), F.col("v").alias("component")).union(
        roots.select("id", F.col("id").alias("component"))
    )
