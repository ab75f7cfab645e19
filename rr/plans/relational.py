"""Relational operators around the methods, each as a query over a built graph or the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from rr.operators import programs
from rr.operators.reduce import reduce_graph
from rr.operators.superstep import run_program
from rr.plans import graph as G
from rr.plans import sql
from rr.plans.lineage import cut
from rr.plans.queries import _g, _r12, _source, query
from rr.sources.tables import table

_wg = sql.with_graph

query("op_subgraph", _wg("basket", " SELECT src, dst, w FROM e WHERE w >= 10 AND src % 2 = 0 AND dst % 2 = 0"))(lambda s, d: G.subgraph(_g(s, d, "basket"), F.col("w") >= 10, F.col("id") % 2 == 0).edges)
query("op_mask_new", _wg("trade_loop", " SELECT src, dst FROM e WHERE src NOT IN (SELECT id FROM deg WHERE ind = 0)"))(lambda s, d: (lambda g: reduce_graph(g, rules=(1,)).edges.where("not is_new").select("src", "dst"))(_g(s, d, "trade_loop")))
query("op_broadcast_hubs", _wg("supply_loop", " SELECT src, dst FROM e WHERE dst IN (SELECT id FROM deg ORDER BY ind DESC, id LIMIT 20)"))(lambda s, d: (lambda g: g.edges.join(F.broadcast(G.degrees(g).orderBy(F.desc("ind"), "id").limit(20).select(F.col("id").alias("dst"))), "dst", "left_semi").select("src", "dst"))(_g(s, d, "supply_loop")))
query("op_two_hop", _wg("near_vectors", " SELECT a.src a, a.dst b, b.dst c, a.w + b.w w FROM e a JOIN e b ON a.dst = b.src WHERE a.src <> b.dst"))(lambda s, d: G.two_hop(_g(s, d, "near_vectors"), "merge"))
query("op_two_hop_hash", _wg("nation_flow", " SELECT a.src a, a.dst b, b.dst c, a.w + b.w w FROM e a JOIN e b ON a.dst = b.src WHERE a.src <> b.dst"))(lambda s, d: G.two_hop(_g(s, d, "nation_flow"), "shuffle_hash"))
query("op_full_outer", _wg("nation_flow", " SELECT coalesce(a.id, b.id) id, a.n outs, b.n ins FROM (SELECT src id, count(*) n FROM e WHERE w > 1000 GROUP BY src) a FULL JOIN (SELECT dst id, count(*) n FROM e WHERE w < 300 GROUP BY dst) b ON a.id = b.id"))(
    lambda s, d: (lambda e: e.where("w > 1000").groupBy(F.col("src").alias("id")).agg(F.count("*").alias("outs")).join(e.where("w < 300").groupBy(F.col("dst").alias("id")).agg(F.count("*").alias("ins")), "id", "full_outer"))(_g(s, d, "nation_flow").edges))
query("op_semi", _wg("trade_loop", " SELECT src, dst, w FROM e WHERE src IN (SELECT dst FROM e WHERE src = (SELECT min(src) FROM e))"))(lambda s, d: (lambda g: g.edges.join(g.edges.where(F.col("src") == _source(g)).select(F.col("dst").alias("src")).distinct(), "src", "left_semi").select("src", "dst", "w"))(_g(s, d, "trade_loop")))
query("op_anti", _wg("region_tree", " SELECT id FROM v WHERE id NOT IN (SELECT src FROM e)"))(lambda s, d: G.dangling(_g(s, d, "region_tree")))
query("op_dangling", _wg("event_chain", " SELECT id FROM deg WHERE outd = 0"))(lambda s, d: G.dangling(_g(s, d, "event_chain")))
@query("op_theta_pairs", "SELECT a.p_partkey a, b.p_partkey b FROM part a JOIN part b ON a.p_size < b.p_size AND abs(a.p_retailprice - b.p_retailprice) <= 0.05")
def _theta(s, d):
    """Pairs of parts of different sizes at nearly one price, with no equality to join on: prices are dealt into bands as
    wide as the bound, and each part meets its own band and the two beside it."""
    p = table(s, d, "part").select("p_partkey", "p_size", "p_retailprice", F.floor(F.col("p_retailprice") / 0.05).alias("band"))
    a = p.select(F.col("p_partkey").alias("a"), F.col("p_size").alias("sa"), F.col("p_retailprice").alias("pa"), F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1)).alias("band"))
    b = p.select(F.col("p_partkey").alias("b"), F.col("p_size").alias("sb"), F.col("p_retailprice").alias("pb"), "band")
    return a.join(b, "band").where("sa < sb and abs(pa - pb) <= 0.05D").select("a", "b")


@query("op_range_join", "SELECT a.event_id a, b.event_id b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 60 SECOND")
def _range(s, d):
    """Pairs of one user's events within a minute: equal keys on a minute bucket and the next one, then the bound."""
    e = table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    left = e.select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"), F.explode(F.array(F.floor(F.col("t") / 60_000_000), F.floor(F.col("t") / 60_000_000) + 1)).alias("k"))
    right = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), F.floor(F.col("t") / 60_000_000).alias("k"))
    return left.join(right, ["user_id", "k"]).where("tb > ta and tb <= ta + 60000000").select("a", "b")


@query("op_asof", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, k.o_orderdate AS latest FROM (SELECT DISTINCT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, o_custkey c FROM lineitem JOIN orders ON l_orderkey = o_orderkey) l ASOF LEFT JOIN (SELECT DISTINCT o_custkey, o_orderdate FROM orders) k ON k.o_custkey = l.c AND l.l_shipdate >= k.o_orderdate")
def _asof(s, d):
    """The customer's latest order not after each shipment, for all shipments: a union in time order and the last order seen."""
    o = table(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    line = table(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate").distinct()
    line = line.join(o.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    left = line.select("o_custkey", F.col("l_shipdate").alias("t"), F.lit(1).alias("side"), "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.lit(None).cast("timestamp").alias("od"))
    right = o.select("o_custkey", F.col("o_orderdate").alias("t"), F.lit(0), *(F.lit(None).cast(x) for x in ("long", "int", "long", "long")), F.col("o_orderdate"))
    w = Window.partitionBy("o_custkey").orderBy("t", "side")
    both = left.union(right).withColumn("latest", F.last("od", ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return both.where("side = 1").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "latest")


query("op_interval", "SELECT a.o_orderkey a, b.o_orderkey b FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND a.o_orderdate < b.o_orderdate + INTERVAL 10 DAY AND b.o_orderdate < a.o_orderdate + INTERVAL 10 DAY")(
    lambda s, d: (lambda o: o.alias("a").join(o.alias("b"), F.expr("a.o_custkey = b.o_custkey and a.o_orderkey < b.o_orderkey and a.o_orderdate < b.o_orderdate + interval 10 days and b.o_orderdate < a.o_orderdate + interval 10 days")).select(F.col("a.o_orderkey").alias("a"), F.col("b.o_orderkey").alias("b")))(table(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate")))
query("op_null_safe", "SELECT a.k, count(*) n FROM (SELECT CASE WHEN doc_id % 3 = 0 THEN NULL ELSE lang END k FROM documents) a JOIN (SELECT DISTINCT CASE WHEN doc_id % 3 = 0 THEN NULL ELSE lang END k FROM documents) b ON a.k IS NOT DISTINCT FROM b.k GROUP BY a.k")(
    lambda s, d: (lambda k: k.alias("a").join(k.distinct().alias("b"), F.col("a.k").eqNullSafe(F.col("b.k"))).groupBy("a.k").agg(F.count("*").alias("n")))(table(s, d, "documents").select(F.when(F.col("doc_id") % 3 == 0, None).otherwise(F.col("lang")).alias("k"))))
query("op_neighbor_sets", _wg("nation_flow", " SELECT src id, list_sort(list(DISTINCT dst))::VARCHAR nb FROM e GROUP BY src"))(lambda s, d: _g(s, d, "nation_flow").edges.groupBy(F.col("src").alias("id")).agg(F.concat(F.lit("["), F.array_join(F.array_sort(F.collect_set("dst")), ", "), F.lit("]")).alias("nb")))
query("op_count_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) parts FROM lineitem GROUP BY l_suppkey")(lambda s, d: table(s, d, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts")))
query("op_approx_distinct", "SELECT true AS close")(lambda s, d: table(s, d, "lineitem").agg((F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.countDistinct("l_partkey") - 1) < 0.1).alias("close")))
query("op_quantiles", "SELECT quantile_cont(l_quantity, 0.25)::DOUBLE q1, quantile_cont(l_quantity, 0.5)::DOUBLE q2, quantile_cont(l_quantity, 0.99)::DOUBLE q99 FROM lineitem")(lambda s, d: table(s, d, "lineitem").agg(*(F.percentile("l_quantity", F.lit(p)).alias(n) for p, n in ((0.25, "q1"), (0.5, "q2"), (0.99, "q99")))))

_EDIT = ", x AS (SELECT CASE WHEN ind = 0 THEN 1 WHEN outd = 0 THEN 2 WHEN ind = 1 AND outd = 1 THEN 3 ELSE 0 END AS rule, CASE WHEN ind + outd > 10 THEN 'hub' ELSE 'plain' END AS kind FROM deg)"


def _classes(s, d):
    deg = G.degrees(_g(s, d, "trade_loop"))
    rule = F.when(F.col("ind") == 0, 1).when(F.col("outd") == 0, 2).when((F.col("ind") == 1) & (F.col("outd") == 1), 3).otherwise(0)
    return deg.select(rule.alias("rule"), F.when(F.col("ind") + F.col("outd") > 10, "hub").otherwise("plain").alias("kind"))


query("op_cube_edits", _wg("trade_loop", f"{_EDIT} SELECT rule, kind, count(*) n, grouping(rule)::INT gr, grouping(kind)::INT gk FROM x GROUP BY CUBE (rule, kind)"))(lambda s, d: _classes(s, d).cube("rule", "kind").agg(F.count("*").alias("n"), F.grouping("rule").cast("int").alias("gr"), F.grouping("kind").cast("int").alias("gk")))
query("op_rollup", _wg("trade_loop", f"{_EDIT} SELECT rule, kind, count(*) n FROM x GROUP BY ROLLUP (rule, kind)"))(lambda s, d: _classes(s, d).rollup("rule", "kind").agg(F.count("*").alias("n")))
query("op_grouping_sets", _wg("trade_loop", f"{_EDIT} SELECT rule, kind, count(*) n FROM x GROUP BY GROUPING SETS ((rule), (kind))"))(lambda s, d: _classes(s, d).groupingSets([[F.col("rule")], [F.col("kind")]], F.col("rule"), F.col("kind")).agg(F.count("*").alias("n")))
query("op_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")(lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0))
query("op_conditional", _wg("supply_loop", " SELECT count(*) FILTER (ind > 100) hubs, count(*) FILTER (outd = 0) ends, sum(CASE WHEN ind = outd THEN 1 ELSE 0 END)::BIGINT even FROM deg"))(lambda s, d: G.degrees(_g(s, d, "supply_loop")).agg(F.count_if(F.col("ind") > 100).alias("hubs"), F.count_if(F.col("outd") == 0).alias("ends"), F.sum(F.when(F.col("ind") == F.col("outd"), 1).otherwise(0)).alias("even")))
query("op_salted", _wg("supply_loop", " SELECT dst id, sum(w)::DOUBLE total, count(*) n FROM e GROUP BY dst"))(lambda s, d: _g(s, d, "supply_loop").edges.groupBy("dst", F.pmod(F.xxhash64("src"), F.lit(8)).alias("salt")).agg(F.sum("w").alias("t"), F.count("*").alias("c")).groupBy(F.col("dst").alias("id")).agg(F.sum("t").alias("total"), F.sum("c").alias("n")))
query("op_bool_aggs", _wg("nation_flow", " SELECT src, bool_and(w > 100) a, bool_or(w > 5000) o FROM e GROUP BY src"))(lambda s, d: _g(s, d, "nation_flow").edges.groupBy("src").agg(F.bool_and(F.col("w") > 100).alias("a"), F.bool_or(F.col("w") > 5000).alias("o")))
query("op_lag", "SELECT event_id, lag(event_id) OVER w AS prev, lead(value, 2) OVER w AS nxt2 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(lambda s, d: (lambda w: table(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("prev"), F.lead("value", 2).over(w).alias("nxt2")))(Window.partitionBy("user_id").orderBy("ts", "event_id")))
query("op_running_sum", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS run FROM orders")(lambda s, d: table(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)), 2).alias("run")))
query("op_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("last_hour")))
query("op_first_last", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS f, last_value(event_id) OVER w AS l, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda s, d: (lambda w: table(s, d, "events").select("user_id", F.first_value("event_id").over(w).alias("f"), F.last_value("event_id").over(w).alias("l"), F.nth_value("event_id", 2).over(w).alias("second")).distinct())(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
@query("op_sort", "SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice DESC, o_orderkey) AS place FROM orders")
def _sort(s, d):
    """Every order's place in the global order: a range-partitioned sort, numbered inside partitions and shifted by the
    counts of those before."""
    o = table(s, d, "orders").select("o_orderkey", "o_totalprice")
    parts = int(s.conf.get("spark.sql.shuffle.partitions"))
    # written once, so that both readings see the same partitions
    o = cut(o.repartitionByRange(parts, F.desc("o_totalprice"), F.asc("o_orderkey")).withColumn("part", F.spark_partition_id()), "ranges")
    sizes = o.groupBy("part").agg(F.count("*").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a partition
    shift = sizes.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("shift"))
    inside = F.row_number().over(Window.partitionBy("part").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return o.withColumn("own", inside).join(F.broadcast(shift), "part").select("o_orderkey", (F.col("own") + F.col("shift")).alias("place"))


query("op_topk_group", _wg("supply_loop", " SELECT dst, src, w FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY w DESC, src) n FROM e) WHERE n <= 3"))(lambda s, d: _g(s, d, "supply_loop").edges.withColumn("n", F.row_number().over(Window.partitionBy("dst").orderBy(F.desc("w"), "src"))).where("n <= 3").select("dst", "src", "w"))
query("op_union", _wg("nation_flow", " SELECT src, dst, w FROM e UNION ALL SELECT dst, src, w FROM e"))(lambda s, d: G.undirected(_g(s, d, "nation_flow").edges))
query("op_intersect_all", _wg("near_vectors", " SELECT src, dst FROM e INTERSECT ALL SELECT dst, src FROM e"))(lambda s, d: (lambda e: e.select("src", "dst").intersectAll(e.select("dst", "src")))(_g(s, d, "near_vectors").edges))
query("op_except_all", _wg("near_vectors", " SELECT src, dst FROM e EXCEPT ALL SELECT dst, src FROM e"))(lambda s, d: (lambda e: e.select("src", "dst").exceptAll(e.select("dst", "src")))(_g(s, d, "near_vectors").edges))
query("op_subtract", _wg("near_vectors", " SELECT src FROM e WHERE w < 1000000 EXCEPT SELECT dst FROM e WHERE w > 2000000"))(lambda s, d: (lambda e: e.where("w < 1000000").select("src").subtract(e.where("w > 2000000").select("dst")))(_g(s, d, "near_vectors").edges))
query("op_distinct", "SELECT DISTINCT l_suppkey, l_returnflag FROM lineitem")(lambda s, d: table(s, d, "lineitem").select("l_suppkey", "l_returnflag").distinct())
query("op_json_props", "SELECT json_extract_string(props, '$.k')::INT k, count(*) n FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").select(F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count("*").alias("n")))
@query("op_array_overlap", _wg("nation_flow", ", t AS (SELECT src id, list(dst) nb FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) n FROM e) WHERE n <= 3 GROUP BY src) SELECT a.id a, b.id b, len(list_intersect(a.nb, b.nb))::INT common FROM t a JOIN t b ON a.id < b.id WHERE list_has_any(a.nb, b.nb)"))
def _overlap(s, d):
    """Pairs of nations whose three greatest flows meet, joined on what they share."""
    top = Window.partitionBy("src").orderBy(F.desc("w"), "dst")
    t = _g(s, d, "nation_flow").edges.withColumn("n", F.row_number().over(top)).where("n <= 3").groupBy(F.col("src").alias("id")).agg(F.collect_list("dst").alias("nb"))
    one = t.select("id", "nb", F.explode("nb").alias("x"))
    pairs = one.alias("a").join(one.alias("b"), F.expr("a.x = b.x and a.id < b.id")).where(F.arrays_overlap("a.nb", "b.nb"))
    return pairs.select(F.col("a.id").alias("a"), F.col("b.id").alias("b"), F.size(F.array_intersect("a.nb", "b.nb")).alias("common")).distinct()


query("op_map_hist", "SELECT source, lang, count(*) n FROM documents GROUP BY source, lang")(lambda s, d: table(s, d, "documents").groupBy("source", "lang").agg(F.count("*").alias("n")).groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("m")).select("source", F.explode("m").alias("lang", "n")))
query("op_string_url", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, upper(substr(trim(url), 1, 12)) AS head FROM pages")(lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("host"), F.upper(F.substring(F.trim("url"), 1, 12)).alias("head")))
query("op_date_trunc", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, count(*) n, sum(year(o_orderdate) * 12 + month(o_orderdate))::BIGINT k FROM orders GROUP BY 1")(lambda s, d: table(s, d, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m")).agg(F.count("*").alias("n"), F.sum(F.year("o_orderdate") * 12 + F.month("o_orderdate")).cast("long").alias("k")))
query("op_math", "SELECT event_id, floor(value * 10)::BIGINT f, ceil(sqrt(value))::BIGINT c, round(ln(1 + value), 6) l, least(value, 1.5) lo, greatest(value, 0.25) hi FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.floor(F.col("value") * 10).alias("f"), F.ceil(F.sqrt("value")).alias("c"), F.round(F.log1p("value"), 6).alias("l"), F.least("value", F.lit(1.5)).alias("lo"), F.greatest("value", F.lit(0.25)).alias("hi")))
query("op_khop", _wg("nation_flow", ", h(id, hops) AS (SELECT (SELECT min(src) FROM e), 0 UNION ALL SELECT e.dst, hops + 1 FROM h JOIN e ON e.src = h.id WHERE hops < 2) SELECT id, min(hops)::INT hops FROM h GROUP BY id", True))(lambda s, d: (lambda g: G.khop(g, s.createDataFrame([(_source(g),)], "id long"), 2))(_g(s, d, "nation_flow")))
query("op_reachable", f"WITH c AS ({sql.sssp('trade_loop')}) SELECT id FROM c WHERE val >= 0")(lambda s, d: (lambda g: run_program(g, programs.sssp(_source(g))).values.where(F.col("val") < float("inf")).select("id"))(_g(s, d, "trade_loop")))
query("op_lateral_degrees", _wg("nation_flow", " SELECT s id, count(*) n FROM (SELECT unnest([src, dst]) s FROM e) GROUP BY s"))(lambda s, d: (lambda g: (G.register_views(g, "flow"), s.sql("select id, count(*) n from flow_edges lateral view explode(array(src, dst)) t as id group by id"))[1])(_g(s, d, "nation_flow")))
query("op_lost_edges", _wg("trade_loop", " SELECT src, dst FROM e WHERE src IN (SELECT id FROM deg WHERE ind = 0) OR dst IN (SELECT id FROM deg WHERE outd = 0)"))(lambda s, d: (lambda g, r: g.edges.select("src", "dst").subtract(r.edges.select("src", "dst")))(*_r12(s, d)))
query("op_kept_edges", _wg("trade_loop", " SELECT src, dst FROM e WHERE NOT (src IN (SELECT id FROM deg WHERE ind = 0) OR dst IN (SELECT id FROM deg WHERE outd = 0))"))(lambda s, d: (lambda g, r: g.edges.select("src", "dst").intersect(r.edges.select("src", "dst")))(*_r12(s, d)))
