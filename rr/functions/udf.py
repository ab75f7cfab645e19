"""SQL functions of the methods, and the Python escape hatches for user programs."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructType


def register_functions(spark: SparkSession) -> None:
    """rr_priority(id, seed), rr_weight(policy, a, b) and rr_relax(v, w) as SQL functions over built-ins."""
    spark.sql("create or replace temporary function rr_priority(id bigint, seed int) returns string return md5(concat_ws(':', cast(seed as string), cast(id as string)))")
    spark.sql("create or replace temporary function rr_weight(policy string, a double, b double) returns double return case policy when 'sum' then a + b when 'min' then least(a, b) when 'max' then greatest(a, b) when 'equal' then a else 1.0 end")
    spark.sql("create or replace temporary function rr_relax(v double, w double) returns double return v + w")


@F.pandas_udf(IntegerType())
def smallest_free(used: pd.Series) -> pd.Series:
    """The smallest colour not in each list; for lists too long for array functions."""

    def one(xs) -> int:
        taken, c = set(xs), 0
        while c in taken:
            c += 1
        return c

    return used.map(one)


@F.pandas_udf(DoubleType())
def combine_min(messages: pd.Series) -> float:
    """A user combine as a grouped aggregate."""
    return float(messages.min())


@F.udf(DoubleType(), useArrow=True)
def gather_sum(v, w):
    """A user gather, one row at a time; slow, for programs no column expression can state."""
    return None if v is None or w is None else v + w


@F.udtf(returnType=StructType().add("src", LongType()).add("dst", LongType()).add("w", DoubleType()))
class ParseEdges:
    """Edges of a line 'src dst [w]', fields parted by white space; comment and broken lines give none."""

    def eval(self, line: str):
        parts = (line or "").split()
        if len(parts) >= 2 and not parts[0].startswith(("#", "%")):
            try:
                yield int(parts[0]), int(parts[1]), float(parts[2]) if len(parts) > 2 else 1.0
            except ValueError:
                return


@F.udtf(returnType=StructType().add("id", LongType()).add("neighbor", LongType()))
class ExpandNeighbors:
    """A row for each of the first k neighbours in an array."""

    def eval(self, id: int, neighbors: list, k: int):
        for n in (neighbors or [])[:k]:
            yield id, n


def propose_with(vertices: DataFrame, rule, schema: str) -> DataFrame:
    """Proposals of a user rule written over pandas batches of whole partitions."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield rule(b)

    return vertices.mapInPandas(run, schema)
