"""Running a vertex program to its fixpoint, one Spark job a superstep.

Arcs are laid out once: dealt by src, sorted, and kept on the executors; values go to them, and messages are
shuffled after map-side combining. State has two parts, both written to the shared folder: ``base``, a row a vertex, and
the outcomes of later steps, a row for each vertex reached. A step with few moved vertices reads their arcs, looks up
the old values of the vertices reached and writes those alone; a step with many rewrites ``base``, and so does
a merge after ``DELTAS`` steps or once they hold a good share of the vertices. Where no more than ``FEW`` vertices
moved among ``MANY_ARCS``, their ids go along as a predicate, by which whole batches of the sorted arcs are skipped.

Programs whose messages only improve a value are pushed from moved vertices; others re-evaluate queued vertices over
all their arcs. Every step starts from written tables, so plans don't grow and a lost executor costs one step at most;
arcs that it held are read again from where the graph came from.
"""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from rr.operators import local
from rr.plans.graph import TRACE, Graph
from rr.plans.lineage import cut, release

SWEEP_SHARE = 0.2  # of all vertices: beyond it a step goes over all of them
MERGE_SHARE = 0.2  # of all vertices: as many rows of later outcomes are merged into ``base``
DELTAS = 8
FEW, MANY_ARCS = 500, 5_000_000
MAX_STEPS = 1_000_000
LOCAL_ARCS = 2_000_000  # up to as many, the steps of programs with an array form are made in one task


@dataclass(frozen=True)
class Stop:
    """When to leave a phase early: after k steps, or once few vertices, or small changes, are left."""

    max_steps: int | None = None
    updated_share: float | None = None
    delta: float | None = None

    @staticmethod
    def iters(k: int) -> Stop:
        return Stop(max_steps=k)

    @staticmethod
    def updated_below(share: float) -> Stop:
        return Stop(updated_share=share)

    @staticmethod
    def delta_below(eps: float) -> Stop:
        return Stop(delta=eps)


@dataclass
class RunResult:
    values: DataFrame  # id, val
    trace: list[dict] = field(default_factory=list)
    pending: DataFrame | None = None  # vertices still to be re-evaluated when a run was cut short
    converged: bool = True

    @property
    def edges_read(self) -> int:
        """Messages: arcs whose value went into some vertex."""
        return sum(t["edges_read"] for t in self.trace)

    @property
    def rows_scanned(self) -> int:
        """Arcs that steps went over, with or without a message."""
        return sum(t["scanned"] for t in self.trace)

    @property
    def updates(self) -> int:
        return sum(t["updated"] for t in self.trace)

    @property
    def seconds(self) -> float:
        return sum(t["ms"] for t in self.trace) / 1000

    def trace_table(self, spark, phase: str = "run") -> DataFrame:
        return spark.createDataFrame([(phase, t["step"], t["frontier"], t["updated"], t["edges_read"], t["ms"]) for t in self.trace], TRACE)


def _arcs(graph: Graph, program) -> DataFrame:
    """Arcs as a program reads them."""
    arcs = graph.arcs(program.reads == "both")
    if program.reads == "both":
        arcs = arcs.groupBy("src", "dst").agg(F.min("w").alias("w"))
    return program.prepare(graph, arcs)


def _few(graph: Graph, program) -> bool:
    """Whether one task makes all steps of the program."""
    most = min(LOCAL_ARCS, MANY_ARCS) // (2 if program.reads == "both" or not graph.directed else 1)
    return program.arrays is not None and most > 0 and graph.edges.count() <= most


class Prepared:
    """Arcs of a graph laid out for a program, with out-degrees where it needs them: dealt by src and sorted, unless one task takes
    them all."""

    def __init__(self, graph: Graph, program):
        self.graph, self.program, arcs = graph, program, _arcs(graph, program)
        if not _few(graph, program):
            arcs = arcs.repartition(int(arcs.sparkSession.conf.get("spark.sql.shuffle.partitions")), "src").sortWithinPartitions("src")
        self.arcs = arcs.persist()
        self.n = graph.vertices.count()
        self.m = self.arcs.count()

    def close(self) -> None:
        self.arcs.unpersist()


class _State:
    """Current values of all vertices, and those that moved in the last step."""

    def __init__(self, p: Prepared, start: DataFrame):
        self.p = p
        self.base = cut(start.select("id", "val"), "base")
        self.deltas: list[DataFrame] = []
        self.n_deltas = 0
        self.hot = self.base

    def values(self) -> DataFrame:
        rows = self.base.select("id", "val")
        return self._overlaid(rows) if self.deltas else rows

    def _overlaid(self, rows: DataFrame) -> DataFrame:
        """id, val, ... with values replaced by the latest ones."""
        rest = [c for c in rows.columns if c not in ("id", "val")]
        late = None
        for i, d in enumerate(self.deltas):
            d = d.where(~F.col("val").eqNullSafe(F.col("was"))).select("id", F.struct(F.lit(i).alias("at"), F.col("val").alias("now")).alias("__d"))
            late = d if late is None else late.union(d)
        if len(self.deltas) > 1:
            late = late.groupBy("id").agg(F.max_by("__d", "__d.at").alias("__d"))
        return rows.join(late, "id", "left").select("id", F.when(F.col("__d").isNotNull(), F.col("__d.now")).otherwise(F.col("val")).alias("val"), *rest)

    def old(self, got: DataFrame) -> DataFrame:
        """``got`` (id, ...) with the current value of each vertex as val."""
        rows = got.join(self.base.select("id", "val"), "id")
        return self._overlaid(rows) if self.deltas else rows

    def take(self, touched: DataFrame, whole: bool) -> dict:
        """Make a step's outcome (id, val, was, moved, read) the state; its facts. whole: it has a row a vertex."""
        delta = F.abs(F.col("val").cast("double") - F.col("was").cast("double"))
        facts = {
            "updated": F.sum(F.col("moved").cast("long")), "read": F.sum("read"), "frontier": F.sum((F.col("read") > 0).cast("long")), "rows": F.count(F.lit(1)),
            "delta": F.max(F.when(F.col("moved"), F.coalesce(F.nanvl(delta, F.lit(0.0)), F.lit(0.0)))),
        }
        if self.p.program.cyclic:
            facts["mark"] = F.sum(F.xxhash64("id", "val").cast("decimal(38,0)"))
        seen = Observation()
        touched = cut(touched.observe(seen, *(c.alias(k) for k, c in facts.items())), "state")
        row = {k: v or 0 for k, v in seen.get.items()}
        self.hot = touched.where("moved").select("id", "val")
        if whole:
            self.close()
            self.base = touched
            return row
        self.deltas.append(touched)
        self.n_deltas += row["rows"]
        if len(self.deltas) == DELTAS or self.n_deltas > MERGE_SHARE * self.p.n:
            base = cut(self.values(), "base")
            release(self.base, *self.deltas[:-1])  # the last one still has the moved vertices
            self.base, self.deltas, self.n_deltas = base, [], 0
        return row

    def close(self) -> None:
        release(self.base, *self.deltas)
        self.deltas, self.n_deltas = [], 0


def _advance(p: Prepared, state: _State, queue: DataFrame | None, updated: int, first: bool, along: DataFrame | None = None) -> tuple[DataFrame, bool, int | None]:
    """Outcome of one step (id, val, was, moved, read), whether it has a row a vertex, and None if all arcs were gone
    over. queue: ids to re-evaluate, or None for all of them, or for those that messages reach. along: arcs to send on."""
    program, scanned = p.program, None
    push = program.push and (not first or along is not None)
    whole = queue is None and along is None and (not push or updated > SWEEP_SHARE * p.n)
    if along is not None:
        sent, scanned = along.join(state.values().select(F.col("id").alias("src"), "val"), "src"), -1
    elif push:
        arcs, hot = p.arcs, state.hot
        if updated <= FEW and p.m > MANY_ARCS:
            arcs, scanned = arcs.where(F.col("src").isin([r["id"] for r in hot.select("id").collect()])), -1
        sent = arcs.join(hot.select(F.col("id").alias("src"), "val"), "src")
    else:
        arcs = p.arcs if queue is None else p.arcs.join(queue.select(F.col("id").alias("dst")), "dst", "left_semi")
        sent = arcs.join(state.values().select(F.col("id").alias("src"), "val"), "src")
    got = program.combine(sent, state.values).withColumnRenamed("dst", "id")
    if queue is not None:
        got = queue.select("id").join(got, "id", "left")
    rows = state.values().join(got, "id", "left") if whole else state.old(got)
    new = program.apply(F.col("val"), F.col("got"))
    if push:
        new = F.when(F.col("got").isNull(), F.col("val")).otherwise(new)
    out = rows.select("id", new.alias("val"), F.col("val").alias("was"), F.coalesce("read", F.lit(0)).alias("read"))
    # a change too small to pass on is still kept, so that it can't be lost
    moved = F.coalesce(program.changed(F.col("was"), F.col("val")), F.lit(False))
    return out.withColumn("moved", moved), whole, scanned


def _out_of(p: Prepared, state: _State) -> DataFrame:
    """Vertices with an arc from a moved vertex."""
    return p.arcs.select("src", "dst").join(state.hot.select(F.col("id").alias("src")), "src", "left_semi").select(F.col("dst").alias("id")).distinct()


def run_program(graph: Graph, program, *, max_iter: int | None = None, init: DataFrame | None = None, seeds: DataFrame | None = None, mode: str = "frontier", stop: Stop | None = None, prepared: Prepared | None = None, first_arcs: DataFrame | None = None, watch=None) -> RunResult:
    """Run to a fixpoint, or until ``max_iter`` or ``stop``; ``converged`` tells which.

    init: id, val to start from (the program's own start elsewhere); seeds: ids to re-evaluate first (the program's
    own first queue, or, for a given start, all vertices); first_arcs: instead, the arcs along which values are sent
    first, for programs whose messages only improve. mode 'sweep' re-evaluates every vertex in every step.
    watch: called with the step and the current id, val after each step. A run without a limit that hasn't settled
    after ``MAX_STEPS`` steps fails.
    """
    stop = stop or Stop()
    limit = min((x for x in (max_iter, stop.max_steps, program.max_iter) if x is not None), default=None)
    start = program.start(graph)
    if init is not None:
        start = start.join(init.select("id", F.col("val").alias("given")), "id", "left").withColumn("val", F.coalesce("given", "val")).drop("given")
    queue = None if mode == "sweep" else seeds if seeds is not None or init is not None else program.first_queue(graph)
    queue = None if queue is None else queue.select("id").distinct()
    if watch is None and (_few(graph, program) if prepared is None else program.arrays is not None and prepared.m <= min(LOCAL_ARCS, MANY_ARCS)):
        done = _at_once(program, prepared.arcs if prepared else _arcs(graph, program), start, queue, first_arcs, mode, limit, stop)
        if done is not None:
            return done
    p = prepared or Prepared(graph, program)
    state = _State(p, start)
    trace: list[dict] = []
    updated, seen, settled = p.n, [], False
    sweeping = mode == "sweep" or program.sweep_only
    step = 0
    while limit is None or step < limit:
        step += 1
        if step > MAX_STEPS:
            raise RuntimeError(f"{program.name} has not settled after {MAX_STEPS} steps")
        began = time.time()
        first = step == 1
        use = None if sweeping else (queue if first else None if program.push else _out_of(p, state) if updated <= SWEEP_SHARE * p.n else None)
        touched, whole, scanned = _advance(p, state, use, updated, first, first_arcs if first else None)
        row = state.take(touched, whole)
        updated = row["updated"]
        trace.append({"step": step, "frontier": row["frontier"], "updated": updated, "edges_read": row["read"], "scanned": p.m if scanned is None else row["read"], "ms": int((time.time() - began) * 1000), "delta": row["delta"]})
        if watch is not None:
            watch(step, state.values())
        if updated == 0:
            if program.final_sweep and not sweeping:
                sweeping = True  # changes under the tolerance were not passed on: end with full sweeps
                continue
            settled = True
            break
        if program.cyclic:
            if row["mark"] in seen[-2:-1]:
                break
            seen.append(row["mark"])
        if stop.updated_share is not None and updated < stop.updated_share * p.n:
            break
        if stop.delta is not None and row["delta"] < stop.delta:
            break
    values = cut(state.values(), "values")
    pending = None if settled or not step else cut(_out_of(p, state), "pending")
    state.close()
    if prepared is None:
        p.close()
    return RunResult(values, trace, pending, settled)


def _at_once(program, arcs: DataFrame, start: DataFrame, queue, first_arcs, mode: str, limit, stop: Stop) -> RunResult | None:
    """The same steps in one task, for few arcs; None without any vertex."""
    rules = {"name": program.name, "limit": limit, "most": MAX_STEPS, "share": SWEEP_SHARE, "push": program.push, "tol": program.tol, "sweep": mode == "sweep" or program.sweep_only, "final": program.final_sweep, "cyclic": program.cyclic, "updated_share": stop.updated_share, "delta": stop.delta}
    done = cut(local.run(start, arcs, first_arcs, queue, rules, program.arrays, program.kind), "values")
    row = done.where("id is null").first()
    if row is None:
        return None
    facts = json.loads(row["facts"])
    if "failed" in facts:
        raise RuntimeError(facts["failed"])
    values = done.where("id is not null")
    settled, trace = facts["settled"], facts["trace"]
    return RunResult(values.select("id", "val"), trace, None if settled or not trace else values.where("pending").select("id"), settled)


def certify(graph: Graph, values: DataFrame, program) -> bool:
    """Whether a full sweep of the graph changes nothing."""
    p = Prepared(graph, program)
    state = _State(p, values)
    touched, _, _ = _advance(p, state, None, p.n, True)
    still = touched.where("moved").limit(1).count() == 0
    state.close()
    p.close()
    return still
