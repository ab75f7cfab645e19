"""How far to reduce, and the cut of the ordered edits at that point."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Budget:
    """A share of edges to keep in percent, a count of edits, or neither: all there are of rules 1-4."""

    percent: float | None = None
    count: int | None = None

    @staticmethod
    def erp(percent: float) -> Budget:
        return Budget(percent=percent)

    @staticmethod
    def edits(k: int) -> Budget:
        return Budget(count=k)

    @staticmethod
    def all() -> Budget:
        return Budget()

    def deficit(self, m: int, saved: int, edits: int) -> int | None:
        """What is still to be saved (edges, or edits), None without a limit."""
        if self.percent is not None:
            return max(0, -int(-(m * (1 - self.percent / 100) - saved) // 1))
        return None if self.count is None else max(0, self.count - edits)


def cut_edits(edits: DataFrame, need: int | None, by: str = "saved") -> DataFrame:
    """The shortest prefix in priority order whose sum of ``by`` (or count, by=None) reaches ``need``.

    Sums are taken for buckets of the priority's first characters, at most a rule and 16 bits of hash, so the table
    that the driver cumulates has a fixed bound; only the boundary bucket is summed edit by edit.
    """
    if need is None:
        return edits
    if need <= 0:
        return edits.limit(0)
    amount = F.col(by) if by else F.lit(1)
    head = F.substring("prio", 1, 5)
    totals = sorted((r["h"], r["s"] or 0) for r in edits.groupBy(head.alias("h")).agg(F.sum(amount).alias("s")).collect())
    run, edge = 0, None
    for h, s in totals:
        if run + s >= need:
            edge = h
            break
        run += s
    if edge is None:
        return edits
    before = F.coalesce(F.sum(amount).over(Window.orderBy("prio").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    boundary = edits.where(head == edge).withColumn("__b", before).where(F.col("__b") < need - run).drop("__b")
    return edits.where(head < edge).unionByName(boundary)
