"""Edge streams around the methods: windows, late data, per-user state, and warm refresh of fixpoints."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rr.operators.superstep import RunResult, run_program
from rr.plans.graph import EDGE, Graph, canonical, dedupe
from rr.plans.lineage import cut, release, scratch_path

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def edge_files(spark: SparkSession, path: str, format: str = "parquet") -> DataFrame:
    """A stream of edges from files under the fixed schema."""
    return spark.readStream.schema(EDGE).format(format).load(path)


def event_stream(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream; the name is a pattern so that one file and a folder both work."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).option("pathGlobFilter", "*.parquet").parquet(f"{folder}/events.parquet*")


def window_counts(events: DataFrame, kind: str, size: str, slide: str | None = None, late: str = "0 seconds") -> DataFrame:
    """Events and summed value by type in tumbling, sliding or session windows, late rows beyond the mark dropped."""
    w = F.session_window("ts", size) if kind == "session" else F.window("ts", size, slide) if kind == "sliding" else F.window("ts", size)
    keys = ["user_id"] if kind == "session" else ["event_type"]
    out = events.withWatermark("ts", late).groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n"), F.round(F.sum("value"), 6).alias("total"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n", "total")


def _successor(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
    last = state.get[0] if state.exists else None
    ids = rows["event_id"].tolist()
    src = ([last] if last is not None else []) + ids[:-1]
    dst = ids if last is not None else ids[1:]
    state.update((int(ids[-1]),))
    yield pd.DataFrame({"src": src, "dst": dst, "w": 1.0}, columns=["src", "dst", "w"]).astype({"src": "int64", "dst": "int64", "w": "float64"})


def successors(events: DataFrame) -> DataFrame:
    """An edge from each user's last event to the next; the last id of every user is the state."""
    return events.select("user_id", "event_id", "ts").groupBy("user_id").applyInPandasWithState(_successor, EDGE, "last long", "append", "NoTimeout")


def deduplicated(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def join_static(events: DataFrame, users: DataFrame, on: str = "user_id") -> DataFrame:
    return events.join(users, on, "left")


def join_interval(left: DataFrame, right: DataFrame, seconds: int, late: str = "1 hour") -> DataFrame:
    """Pairs of one user's rows of two streams at most so many seconds apart."""
    a = left.select(F.col("user_id").alias("ua"), F.col("event_id").alias("a"), F.col("ts").alias("ta")).withWatermark("ta", late)
    b = right.select(F.col("user_id").alias("ub"), F.col("event_id").alias("b"), F.col("ts").alias("tb")).withWatermark("tb", late)
    near = F.expr(f"ua = ub and tb >= ta and tb <= ta + interval {seconds} seconds and a <> b")
    return a.join(b, near).select("a", "b")


def refresh(graph: Graph, values: DataFrame, new_edges: DataFrame, program, fold: str = "min") -> tuple[Graph, RunResult]:
    """A batch of inserted edges: the fixpoint is refined from the last values, starting at the edges' ends.

    Sound for programs whose values only improve when edges are added (shortest and widest paths in self form,
    components) and for ranks, whose siblings of a changed source are queued too.
    """
    fresh = dedupe(canonical(new_edges), fold)
    edges = dedupe(graph.edges.select("src", "dst", "w").unionByName(fresh), fold)
    g = Graph.of(edges, graph.vertices, fold=None, directed=graph.directed).persist()
    first = fresh.select(F.col("dst").alias("id"))
    if program.reads == "both":
        first = first.union(fresh.select(F.col("src").alias("id")))
    if program.needs_degree:
        first = first.union(edges.join(fresh.select("src").distinct(), "src", "left_semi").select(F.col("dst").alias("id")))
    first = first.union(g.vertices.select("id").join(graph.vertices.select("id"), "id", "left_anti")).distinct()
    return g, run_program(g, program, init=values, seeds=first)


class Refresher:
    """foreachBatch target that keeps a program's values current under a stream of edges.

    Every batch's graph and values are written tables, so neither plans nor memory grow with the batches.
    """

    def __init__(self, graph: Graph, program, values: DataFrame | None = None, fold: str = "min"):
        self.graph, self.program, self.fold = graph, program, fold
        self.values = values if values is not None else run_program(graph, program).values
        self.batches = 0

    def __call__(self, batch: DataFrame, epoch: int) -> None:
        before = self.graph
        g, result = refresh(before, self.values, batch, self.program, self.fold)
        self.graph = Graph(cut(g.vertices, "vertices"), cut(g.edges, "edges"), g.directed)
        g.unpersist()
        release(before.vertices, before.edges, self.values)
        self.values = result.values
        self.batches += 1


def follow(edges: DataFrame, target: Refresher) -> Refresher:
    """Run a stream of edges through a refresher until all that is there is read."""
    target.graph.edges.sparkSession  # the stream's batches run in the same session
    q = edges.writeStream.foreachBatch(target).trigger(availableNow=True).start()
    q.awaitTermination()
    return target


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there into a table in the shared folder, and read it back.

    In complete mode every batch replaces the result; else batches add to it.
    """
    spark = stream.sparkSession
    path = scratch_path(spark, name)

    def write(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{'all' if mode == 'complete' else f'batch{epoch}'}")

    spark.createDataFrame([], stream.schema).write.parquet(f"{path}/{'all' if mode == 'complete' else 'none'}")
    q = stream.writeStream.outputMode(mode).foreachBatch(write).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", True).parquet(path)
