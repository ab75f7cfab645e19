"""Queries of the streaming and user-function surfaces, with SQL over the same tables."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from rr.functions import udf
from rr.operators import programs
from rr.operators.superstep import run_program
from rr.plans import graph as G
from rr.plans import sql
from rr.plans.lineage import cut, scratch_path
from rr.plans.queries import _finite, _g, _source, query
from rr.sources.tables import table
from rr.streaming import streams

_name = lambda: "rr_" + uuid.uuid4().hex


def _counts(s, d, kind, size, slide=None):
    out = streams.drain(streams.window_counts(streams.event_stream(s, d), kind, size, slide), _name(), "complete")
    return out.select(F.unix_seconds(F.col("start").cast("timestamp")).alias("start_s"), "event_type", "n")


query("st_tumbling", "SELECT floor(epoch(ts) / 3600)::BIGINT * 3600 start_s, event_type, count(*) n FROM events GROUP BY 1, 2")(lambda s, d: _counts(s, d, "tumbling", "1 hour"))
query("st_sliding", "SELECT start_s, event_type, count(*) n FROM (SELECT unnest([floor(epoch(ts) / 1800)::BIGINT * 1800, floor(epoch(ts) / 1800)::BIGINT * 1800 - 1800]) start_s, event_type FROM events) GROUP BY 1, 2")(lambda s, d: _counts(s, d, "sliding", "1 hour", "30 minutes"))
query("st_session", "SELECT user_id, min(epoch_us(ts))::BIGINT start_us, count(*) n FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) g FROM (SELECT *, coalesce(ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE, false) gap FROM events)) GROUP BY user_id, g")(
    lambda s, d: streams.drain(streams.window_counts(streams.event_stream(s, d), "session", "30 minutes"), _name(), "complete").select("user_id", F.unix_micros(F.col("start").cast("timestamp")).alias("start_us"), "n"))
query("st_late", "SELECT floor(epoch(ts) / 3600)::BIGINT * 3600 start_s, event_type, count(*) n FROM events WHERE floor(epoch(ts) / 3600)::BIGINT * 3600 + 3600 <= (SELECT floor(epoch(max(ts))) FROM events) GROUP BY 1, 2")(
    lambda s, d: streams.drain(streams.window_counts(streams.event_stream(s, d), "tumbling", "1 hour"), _name(), "append").select(F.unix_seconds(F.col("start").cast("timestamp")).alias("start_s"), "event_type", "n"))
query("st_successors", f"SELECT src, dst FROM ({sql.EDGES['event_chain']})")(lambda s, d: streams.drain(streams.successors(streams.event_stream(s, d)), _name()).select("src", "dst"))
query("st_dedupe", "SELECT count(DISTINCT event_id) n FROM events")(lambda s, d: streams.drain(streams.deduplicated(streams.event_stream(s, d)), _name()).agg(F.count("*").alias("n")))


@query("st_join_static", "SELECT event_id, user_id % 7 AS grp FROM events")
def _join_static(s, d):
    """The static side has every user of the events, written once and read again by each batch."""
    users = cut(table(s, d, "events").select("user_id").where("user_id is not null").distinct().withColumn("grp", F.col("user_id") % 7), "users")
    return streams.drain(streams.join_static(streams.event_stream(s, d), users), _name()).select("event_id", "grp")


query("st_join_interval", "SELECT a.event_id a, b.event_id b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 60 SECOND AND a.event_id <> b.event_id")(lambda s, d: streams.drain(streams.join_interval(streams.event_stream(s, d), streams.event_stream(s, d), 60), _name()))


@query("st_refresh", sql.sssp("nation_flow"))
def _refresh(s, d):
    """Shortest paths kept current by a stream of files that brings half of the edges in four batches."""
    g = _g(s, d, "nation_flow")
    src = _source(g)
    # the source keeps an edge in the first half, so that it is the least vertex of both
    early = g.edges.where((F.col("src") == src) | ((F.col("src") + F.col("dst")) % 2 == 0))
    late = g.edges.where((F.col("src") != src) & ((F.col("src") + F.col("dst")) % 2 != 0))
    path = scratch_path(s, "late")
    late.repartition(4).write.parquet(path)
    old = G.Graph.of(early, g.vertices, fold=None).persist()
    keep = streams.follow(streams.edge_files(s, path).select("src", "dst", "w"), streams.Refresher(old, programs.sssp(src)))
    return _finite(keep.values)


@query("st_edge_files", sql.with_graph("basket", " SELECT src, dst, w FROM e"))
def _edge_files(s, d):
    """A graph's edges written as files and read back as a stream."""
    path = scratch_path(s, "edges")
    _g(s, d, "basket").edges.select("src", "dst", "w").write.parquet(path)
    return streams.drain(streams.edge_files(s, path), _name())


query("udf_scalar", sql.with_graph("basket", " SELECT src, dst, w + 1.0 AS v FROM e"))(lambda s, d: _g(s, d, "basket").edges.select("src", "dst", udf.gather_sum(F.lit(1.0), F.col("w")).alias("v")))
query("udaf_pandas", sql.with_graph("basket", " SELECT dst id, min(w) m FROM e GROUP BY dst"))(lambda s, d: _g(s, d, "basket").edges.groupBy(F.col("dst").alias("id")).agg(udf.combine_min("w").alias("m")))
query("udf_smallest_free", sql.with_graph("nation_flow", ", t AS (SELECT src id, list(dst % 5) u FROM e WHERE w > 1000 GROUP BY src) SELECT id, list_min(list_filter(range(0, len(u) + 1), lambda x: NOT list_contains(u, x)))::INT c FROM t"))(
    lambda s, d: _g(s, d, "nation_flow").edges.where("w > 1000").groupBy(F.col("src").alias("id")).agg(F.collect_list(F.col("dst") % 5).alias("u")).select("id", udf.smallest_free("u").alias("c")))


@query("udtf_neighbors", sql.with_graph("nation_flow", " SELECT src id, dst neighbor FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) n FROM e) WHERE n <= 2"))
def _neighbors(s, d):
    s.udtf.register("rr_expand", udf.ExpandNeighbors)
    _g(s, d, "nation_flow").edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("nb")).createOrReplaceTempView("rr_nb")
    return s.sql("select x.id, x.neighbor from rr_nb, lateral rr_expand(src, nb, 2) x")


@query("udtf_parse_edges", "SELECT c_custkey::BIGINT src, c_nationkey::BIGINT dst, CASE WHEN c_custkey % 5 = 1 THEN 1.0 ELSE c_acctbal END::DOUBLE w FROM customer WHERE c_custkey % 5 < 3")
def _parse(s, d):
    """Every customer as a line of text: edges with and without a weight, comments and broken lines."""
    s.udtf.register("rr_edges", udf.ParseEdges)
    kind, fields = F.col("c_custkey") % 5, [F.col(c).cast("string") for c in ("c_custkey", "c_nationkey", "c_acctbal")]
    line = F.when(kind == 1, F.concat_ws(" ", *fields[:2])).when(kind == 3, F.concat_ws(" ", F.lit("#"), *fields)).when(kind == 4, F.concat_ws(" ", fields[0], F.lit("x"))).otherwise(F.concat_ws(" \t", *fields))
    table(s, d, "customer").select(line.alias("line")).createOrReplaceTempView("rr_lines")
    return s.sql("select x.* from rr_lines, lateral rr_edges(line) x")


@query("sql_functions", sql.with_graph("nation_flow", " SELECT src, md5('42:' || src) AS p, w + 2 * w AS s, w + 1.0 AS r FROM e"))
def _sql_functions(s, d):
    udf.register_functions(s)
    _g(s, d, "nation_flow").edges.createOrReplaceTempView("rr_flow")
    return s.sql("select src, rr_priority(src, 42) p, rr_weight('sum', w, 2 * w) s, rr_relax(1.0D, w) r from rr_flow")


query("user_program", sql.with_graph("nation_flow", ", x AS (SELECT src a, dst b FROM e UNION SELECT dst, src FROM e) SELECT v.id, greatest(v.id, (SELECT max(id) FROM v)) AS val FROM v"))(
    lambda s, d: run_program(_g(s, d, "nation_flow"), programs.VertexProgram("greatest", lambda i: i, lambda v, w: v, F.max, lambda old, got: F.greatest(old, got), reads="both", push=True, kind="long")).values)
