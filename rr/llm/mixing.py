"""Mixing sources to target weights by proportionate-fair scheduling.

Each source's documents, in a seeded shuffle, are cut into blocks of ``block_chars`` characters. Block j of a
source with share w has release floor(j / w) and deadline ceil((j + 1) / w); in every slot the released block
with the earliest deadline goes out, so up to any slot each source is less than one block away from its share.
Shares are the exact weights, as whole numbers over their sum, and the schedule runs over all blocks.

The driver holds a few numbers a block and an entry a source, whatever their count: there is one schedule over
all sources. By default a block has 65,536 characters or, if that is more, what makes about ``MAX_BLOCKS`` blocks of
the corpus.

A source that has run out leaves its slots empty and the others keep their proportions. All rows stay. Default
targets are the sources' sizes to the power ``alpha``. Null sources are a source of their own; null or empty
texts have no size and stay in the block at their place. Repeated rows each get a place. An empty table is empty.
Texts of any length are one row of their block. Other columns are ignored by ``mix`` and carried along by ``ordered``.
"""

from __future__ import annotations

import heapq
import math
from array import array
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rr.plans.lineage import cut, release

BLOCK_CHARS, MAX_BLOCKS = 65_536, 1 << 20
MAX_SOURCES, GROUP_SOURCES = 100_000, 10_000  # bounds of an earlier schedule of two levels; nothing depends on them
BUCKET_ROWS = 2_000


def exact_shares(weights: dict) -> tuple[dict, int]:
    """Weights as whole numbers and their sum, in exactly the given proportions."""
    if any(w <= 0 for w in weights.values()):
        raise ValueError("weights must be positive")
    exact = {s: w.as_integer_ratio() for s, w in weights.items()}
    scale = math.lcm(*{d for _, d in exact.values()})
    whole = {s: n * (scale // d) for s, (n, d) in exact.items()}
    return whole, sum(whole.values())


def _slots(shares: Sequence[int], total: int, own: Sequence[Sequence[int]]) -> Iterator[tuple[int, int, int]]:
    """Slot, source and place in ``own[source]`` of every block, slot by slot; sources are in the order that breaks ties."""
    waiting = [(own[i][0] * total // shares[i], i, 0) for i in range(len(shares)) if len(own[i])]  # release, source, place
    heapq.heapify(waiting)
    ready: list[tuple[int, int, int]] = []
    t = 0
    while waiting or ready:
        if not ready:
            t = max(t, waiting[0][0])
        while waiting and waiting[0][0] <= t:
            _, i, j = heapq.heappop(waiting)
            heapq.heappush(ready, (-(-(int(own[i][j]) + 1) * total // shares[i]), i, j))
        deadline, i, j = heapq.heappop(ready)
        if t >= deadline:
            raise AssertionError("a block missed its deadline")
        yield t, i, j
        if j + 1 < len(own[i]):
            heapq.heappush(waiting, (max(t + 1, int(own[i][j + 1]) * total // shares[i]), i, j + 1))
        t += 1


def schedule(shares: dict, total: int, blocks: dict[object, int | Iterable[int]]) -> dict[object, list[int]]:
    """For each source, of share shares / total, the slots of its blocks; earliest deadline first among those released.

    ``blocks`` are a source's count of blocks, or the ascending numbers of those that it has. Slots in which nothing
    is released stay empty.
    """
    names = sorted(shares)
    own = [range(b) if isinstance(b, int) else b for b in (blocks[s] for s in names)]
    out: list[list[int]] = [[] for _ in names]
    for t, i, _ in _slots([shares[s] for s in names], total, own):
        out[i].append(t)
    return dict(zip(names, out))


def _source() -> Column:
    """The source's name with a letter before it, so that no name is taken for a null."""
    return F.when(F.col("source").isNull(), "n").otherwise(F.concat(F.lit("s"), F.col("source").cast("string")))


def _narrow(docs: DataFrame, seed: int) -> DataFrame:
    return docs.select(
        "doc_id",
        "source",
        _source().alias("__source"),
        F.coalesce(F.length(F.col("text").cast("string")), F.lit(0)).cast("long").alias("__size"),
        F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("doc_id").cast("string"))).alias("__order"),
    )


def _blocks(rows: DataFrame, sizes: DataFrame, block_chars: int) -> DataFrame:
    """``rows`` with __block, each row's block in its source's shuffled order; sizes(__source, n, chars).

    Running sums are taken inside buckets of a source's order and shifted by the buckets' totals, so that no
    source is ever sorted in one task; every source has buckets by its own number of rows.
    """
    buckets = sizes.select("__source", F.ceil(F.col("n") / BUCKET_ROWS).cast("long").alias("__buckets"))
    # buckets are stretches of the shuffled order: the first 40 bits of the digest, scaled
    spot = F.conv(F.substring("__order", 1, 10), 16, 10).cast("long")
    rows = rows.join(buckets, "__source").withColumn("__bucket", F.floor(spot * F.col("__buckets") / F.lit(float(1 << 40))).cast("long")).drop("__buckets")
    totals = rows.groupBy("__source", "__bucket").agg(F.sum("__size").alias("total"))
    before = Window.partitionBy("__source").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("__source", "__bucket", F.coalesce(F.sum("total").over(before), F.lit(0)).alias("__offset"))
    inside = Window.partitionBy("__source", "__bucket").orderBy("__order", "doc_id", "__size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("__run", F.coalesce(F.sum("__size").over(inside), F.lit(0))).join(totals, ["__source", "__bucket"])
    return rows.withColumn("__block", F.floor((F.col("__offset") + F.col("__run")) / block_chars).cast("long")).drop("__bucket", "__offset", "__run")


def _sizes(rows: DataFrame) -> DataFrame:
    return rows.groupBy("__source").agg(F.count("*").alias("n"), F.sum("__size").alias("chars"))


def blocks(docs: DataFrame, block_chars: int = BLOCK_CHARS, seed: int = 42) -> DataFrame:
    """doc_id, source, __source, __size, __order and __block of every row."""
    rows = cut(_narrow(docs, seed), "narrow")
    return _blocks(rows, _sizes(rows), block_chars)


PLAN = "__source string, __block long, slot long, release long, deadline long"


def plan(counts: DataFrame) -> DataFrame:
    """__source, __block, slot, release and deadline of every block; counts(__source, blocks, weight)."""
    got = counts.select("__source", "blocks", "weight").toArrow()
    names, n = got.column("__source").to_pylist(), got.column("blocks").to_pylist()
    shares, total = exact_shares(dict(zip(names, got.column("weight").to_pylist())))
    order = sorted(range(len(names)), key=names.__getitem__)
    whole = [shares[names[i]] for i in order]
    source, block, slot, release, deadline = array("q"), array("q"), array("q"), array("q"), array("q")
    for t, i, j in _slots(whole, total, [range(n[i]) for i in order]):
        source.append(order[i])
        block.append(j)
        slot.append(t)
        release.append(j * total // whole[i])
        deadline.append(-(-(j + 1) * total // whole[i]))
    named = got.column("__source").combine_chunks().cast(pa.large_string()).take(pa.array(np.frombuffer(source, np.int64)))
    columns = [pa.array(np.frombuffer(x, np.int64)) for x in (block, slot, release, deadline)]
    return counts.sparkSession.createDataFrame(pa.table([named, *columns], ["__source", "__block", "slot", "release", "deadline"]), PLAN)


def mix(docs: DataFrame, weights: dict[str | None, float] | None = None, alpha: float = 0.5, block_chars: int | None = None, seed: int = 42) -> DataFrame:
    """Every row of (doc_id, source, text) with block, slot, release, deadline; without the text.

    ``slot`` orders the mixture; rows of one block share it and follow ``__order`` inside it.
    """
    spark = docs.sparkSession
    narrow = cut(_narrow(docs, seed), "narrow")
    sizes = cut(_sizes(narrow), "sizes")
    sources, chars = sizes.agg(F.count("*"), F.coalesce(F.sum("chars"), F.lit(0))).first()
    if not sources:
        return narrow.select("doc_id", "source", *(F.lit(None).cast("long").alias(c) for c in ("block", "slot", "release", "deadline")), "__order")
    rows = cut(_blocks(narrow, sizes, block_chars or max(BLOCK_CHARS, -(-chars // MAX_BLOCKS))), "blocks")
    release(narrow)
    counts = rows.groupBy("__source").agg((F.max("__block") + 1).alias("blocks"))
    if weights is None:
        # a whole number of 2**-20ths keeps the exact shares short
        weight = F.round(F.pow(F.greatest(F.col("chars"), F.lit(1)).cast("double"), F.lit(alpha)) * (1 << 20)) / (1 << 20)
        counts = counts.join(sizes.select("__source", weight.alias("weight")), "__source")
    else:
        given = [("n" if s is None else f"s{s}", float(w)) for s, w in weights.items()]
        counts = counts.join(spark.createDataFrame(given, "__source string, weight double"), "__source", "left")
        if counts.where("weight is null").limit(1).count():
            raise ValueError("a source has no weight")
    placed = rows.join(plan(counts), ["__source", "__block"])
    return placed.select("doc_id", "source", F.col("__block").alias("block"), "slot", "release", "deadline", "__order")


def ordered(docs: DataFrame, **options) -> DataFrame:
    """All rows of ``docs`` with their columns, laid out in the mixture's order across the files written.

    Rows that share id and source stand together, at the first of their places.
    """
    names = docs.columns
    placed = mix(docs, **options).groupBy(F.col("doc_id").alias("__id"), F.col("source").alias("__src")).agg(F.min(F.struct("slot", "__order")).alias("__at"))
    rows = docs.join(placed, F.col("doc_id").eqNullSafe(F.col("__id")) & F.col("source").eqNullSafe(F.col("__src")), "left")
    return rows.orderBy("__at", "__id").select(*(F.col(f"`{c}`") for c in names))
