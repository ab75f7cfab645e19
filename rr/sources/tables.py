"""Tables, edge lists in files, the synthetic generator, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rr.plans.graph import EDGE, Graph, canonical


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A given Parquet table; columns and filters are pruned and pushed by the optimiser."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, sep: str = r"\s+", weighted: bool = False, strict: bool = True) -> DataFrame:
    """Text edge lists of public repositories: two or three fields a line; empty lines and comments (# or %) are left out.

    A line that isn't an edge fails the read; with ``strict=False`` such lines are left out.
    """
    lines = spark.read.text(path).select(F.trim("value").alias("line")).where(~F.col("line").rlike(r"^([#%]|$)"))
    part = F.split("line", sep)
    out = lines.select("line", F.try_element_at(part, F.lit(1)).try_cast("long").alias("src"), F.try_element_at(part, F.lit(2)).try_cast("long").alias("dst"), (F.try_element_at(part, F.lit(3)).try_cast("double") if weighted else F.lit(1.0)).alias("w"))
    sound = F.col("src").isNotNull() & F.col("dst").isNotNull() & F.col("w").isNotNull()
    if strict:
        bad = F.raise_error(F.concat(F.lit("not an edge: "), F.col("line"))).cast("long")
        return canonical(out.select(F.when(sound, F.col("src")).otherwise(bad).alias("src"), "dst", "w"))
    return canonical(out.where(sound))


def edges(spark: SparkSession, path: str, format: str = "parquet") -> DataFrame:
    """Edges in Parquet, ORC, JSON lines or CSV with a header, under the fixed schema."""
    reader = spark.read.schema(EDGE)
    return canonical(reader.option("header", True).csv(path) if format == "csv" else reader.format(format).load(path))


def scale_free(spark: SparkSession, k: int, per_node: int = 16, a: float = 0.5, b: float = 0.1, c: float = 0.1, d: float = 0.3, seed: int = 42, ids: DataFrame | None = None) -> DataFrame:
    """2**k * per_node edges of a recursive-quadrant graph over 2**k vertices, or one for each row of ``ids`` (id), before folding.

    Digit i of an edge is drawn from md5(seed:edge:i), so any engine gives the same edges. Rows are made in the JVM.
    """
    if abs(a + b + c + d - 1) > 1e-9:
        raise ValueError("the quadrants' shares must sum to 1")
    out = spark.range(per_node << k) if ids is None else ids.select("id")
    x = [round(65536 * s) for s in (a, a + b, a + b + c)]
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    for i in range(k):
        r = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("id").cast("string"), F.lit(str(i)))), 1, 4), 16, 10).cast("int")
        src = src * 2 + (r >= x[1]).cast("long")
        dst = dst * 2 + (((r >= x[0]) & (r < x[1])) | (r >= x[2])).cast("long")
    return out.select(src.alias("src"), dst.alias("dst"), F.lit(1.0).alias("w"))


def save_graph(g: Graph, name: str, buckets: int = 8) -> None:
    """Tables <name>_edges, bucketed and sorted by dst, and <name>_vertices, bucketed alike by id."""
    g.edges.write.mode("overwrite").bucketBy(buckets, "dst").sortBy("dst").saveAsTable(f"{name}_edges")
    g.vertices.write.mode("overwrite").bucketBy(buckets, "id").sortBy("id").saveAsTable(f"{name}_vertices")


def load_graph(spark: SparkSession, name: str) -> Graph:
    return Graph(spark.table(f"{name}_vertices"), spark.table(f"{name}_edges"))


def save_values(df: DataFrame, path: str, format: str = "parquet") -> None:
    """Values, traces or edits as Parquet, CSV or JSON lines."""
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if format == "csv" else writer).format(format).save(path)
