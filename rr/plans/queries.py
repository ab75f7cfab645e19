"""Driver queries of the graph engine: every method, variant, baseline, measure and operator, with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rr.functions import weights as W
from rr.operators import guarantees, measures, programs, rules
from rr.operators.arbitration import arbitrate
from rr.operators.budget import Budget
from rr.operators.reduce import absorbed_edges, reduce_graph, relay_edges
from rr.operators.superstep import Prepared, Stop, certify, run_program
from rr.operators.two_phase import map_results, seeds, two_phase, unify, view
from rr.plans import graph as G
from rr.plans import sql
from rr.plans.parallel import at_once
from rr.sources import builders, tables

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if oracle:
            SQL[name] = oracle
        return f

    return add


def _g(spark: SparkSession, d: str, name: str) -> G.Graph:
    return builders.graph(spark, d, name)


def _source(g: G.Graph) -> int:
    """The least vertex with an out-edge."""
    return g.edges.agg(F.min("src")).first()[0] or 0


def _finite(df: DataFrame, reached: float = -1.0) -> DataFrame:
    """Infinite values as -1, for comparison across engines."""
    return df.select("id", F.when(F.col("val") == float("inf"), reached).otherwise(F.col("val")).alias("val"))


# Graphs.
for _name in builders.BUILDERS:
    query(f"g_{_name}_edges", f"SELECT src::BIGINT src, dst::BIGINT dst, w FROM ({sql.EDGES[_name]})")(lambda s, d, n=_name: builders.BUILDERS[n](s, d))

query("g_labelled_docs", sql.with_graph("doc_copies", " SELECT src, dst, w FROM e SEMI JOIN labels a ON e.src = a.doc_id SEMI JOIN labels b ON e.dst = b.doc_id"))(lambda s, d: builders.labelled_docs(s, d).edges)

_DIGITS = " + ".join("(CASE WHEN r{0} >= {1} THEN {2} ELSE 0 END)".format(i, 39322, 1 << (7 - i)) for i in range(8))


@query("scale_free_edges", "WITH q AS (SELECT list_transform(range(8), lambda i: ('0x' || substr(md5('42:' || o_orderkey || ':' || i), 1, 4))::INT) r FROM orders) "
       "SELECT list_sum(list_transform(range(8), lambda i: CASE WHEN r[i + 1] >= 39322 THEN 1 << (7 - i)::INT ELSE 0 END))::BIGINT src, list_sum(list_transform(range(8), lambda i: CASE WHEN (r[i + 1] >= 32768 AND r[i + 1] < 39322) OR r[i + 1] >= 45875 THEN 1 << (7 - i)::INT ELSE 0 END))::BIGINT dst, 1.0::DOUBLE w FROM q")
def _scale_free(s, d):
    """An edge of 256 vertices for every order, drawn from the order's key."""
    return tables.scale_free(s, 8, ids=tables.table(s, d, "orders").select(F.col("o_orderkey").alias("id")))


# Degrees and profiles.
query("deg_all", sql.with_graph("word_adjacency", " SELECT v.id, coalesce(i.n, 0)::BIGINT ind, coalesce(o.n, 0)::BIGINT outd FROM v LEFT JOIN (SELECT dst, count(*) n FROM e GROUP BY 1) i ON i.dst = id LEFT JOIN (SELECT src, count(*) n FROM e GROUP BY 1) o ON o.src = id"))(lambda s, d: G.degrees(_g(s, d, "word_adjacency")).selectExpr("id", "cast(ind as bigint) ind", "cast(outd as bigint) outd"))
query("deg_histogram", sql.with_graph("supply_loop", " SELECT ind::BIGINT ind, outd::BIGINT outd, count(*) n FROM deg GROUP BY ind, outd"))(lambda s, d: G.degree_histogram(_g(s, d, "supply_loop")).selectExpr("cast(ind as bigint) ind", "cast(outd as bigint) outd", "n"))
query("deg_auto_threshold", sql.with_graph("supply_loop", " SELECT floor(quantile_cont(ind, 0.99))::BIGINT threshold FROM deg"))(lambda s, d: s.createDataFrame([(G.degree_threshold(_g(s, d, "supply_loop")),)], "threshold long"))
query("top_hubs", sql.with_graph("supply_loop", " SELECT id, ind::BIGINT ind FROM deg ORDER BY ind DESC, id LIMIT 10"))(lambda s, d: G.degrees(_g(s, d, "supply_loop")).orderBy(F.desc("ind"), "id").limit(10).selectExpr("id", "cast(ind as bigint) ind"))
query("deg_classes", sql.with_graph("nation_flow", " SELECT id, (ntile(4) OVER w)::INT AS quarter, (rank() OVER w)::INT rnk, (dense_rank() OVER (ORDER BY ind))::INT dense, round(percent_rank() OVER w, 6) pct, round(cume_dist() OVER w, 6) cume FROM deg WINDOW w AS (ORDER BY ind, id)"))(
    lambda s, d: (lambda w: G.degrees(_g(s, d, "nation_flow")).select("id", F.ntile(4).over(w).alias("quarter"), F.rank().over(w).alias("rnk"), F.dense_rank().over(Window.orderBy("ind")).alias("dense"), F.round(F.percent_rank().over(w), 6).alias("pct"), F.round(F.cume_dist().over(w), 6).alias("cume")))(Window.orderBy("ind", "id")))

# Preconditions of the rules.
for _r, _graph, _test in ((1, "trade_loop", "ind = 0 AND outd > 0"), (3, "trade_loop", "ind = 1 AND outd = 1"), (4, "supply_loop", "ind > 1000")):
    query(f"t{_r}_candidates", sql.with_graph(_graph, f" SELECT id FROM deg WHERE {_test}"))(lambda s, d, g=_graph, r=_r: rules.first_match(_g(s, d, g), (r,), 1000).select("id"))
query("t5_candidates", sql.with_graph("near_vectors", " SELECT DISTINCT a.src v, b.dst w FROM e a JOIN e b ON a.dst = b.src JOIN e c ON c.src = a.src AND c.dst = b.dst WHERE a.src <> b.dst"))(lambda s, d: G.detours(_g(s, d, "near_vectors").edges).select("v", "w").distinct())
query("t6_drops", sql.with_graph("supply_loop", " SELECT src, dst FROM (SELECT e.src, e.dst, deg.ind, row_number() OVER (PARTITION BY e.dst ORDER BY md5('42:' || e.src || ':' || e.dst), e.src) n FROM e JOIN deg ON deg.id = e.dst WHERE deg.ind > 1000) WHERE n <= least(floor(ind * 0.5), ind - 1)"))(lambda s, d: (lambda g: rules.thin_hub(g, g.vertices, 1000, 0.5, "quota"))(_g(s, d, "supply_loop")))
query("t6_drops_bernoulli", sql.with_graph("supply_loop", " SELECT src, dst FROM (SELECT e.src, e.dst, md5('42:' || e.src || ':' || e.dst) h, row_number() OVER (PARTITION BY e.dst ORDER BY md5('42:' || e.src || ':' || e.dst) DESC, e.src DESC) n FROM e JOIN deg ON deg.id = e.dst WHERE deg.ind > 1000) WHERE n > 1 AND ('0x' || substr(h, 1, 8))::BIGINT / 4294967296.0 < 0.5"))(lambda s, d: (lambda g: rules.thin_hub(g, g.vertices, 1000, 0.5, "bernoulli"))(_g(s, d, "supply_loop")))

# One rule at a time. Origins and terminals only drop; an edge with both a free origin and terminal goes once.
_LIVE = "SELECT src, dst, w FROM e"
query("t1_reduced", sql.with_graph("trade_loop", f" {_LIVE} WHERE src NOT IN (SELECT id FROM deg WHERE ind = 0)"))(lambda s, d: reduce_graph(_g(s, d, "trade_loop"), rules=(1,)).edges.select("src", "dst", "w"))
_RELAY = """, r AS MATERIALIZED (SELECT id, md5('42:' || id) || ':' || id AS p FROM deg WHERE ind = 1 AND outd = 1),
    win AS MATERIALIZED (SELECT id FROM r WHERE id NOT IN (SELECT a.id FROM e JOIN r a ON a.id = e.src JOIN r b ON b.id = e.dst WHERE b.p < a.p UNION ALL SELECT b.id FROM e JOIN r a ON a.id = e.src JOIN r b ON b.id = e.dst WHERE a.p < b.p))"""
_BYPASS = "SELECT src, dst, min(w) w FROM (SELECT src, dst, w FROM e WHERE src NOT IN (SELECT id FROM win) AND dst NOT IN (SELECT id FROM win) UNION ALL SELECT a.src, b.dst, a.w + b.w FROM e a JOIN win ON a.dst = win.id JOIN e b ON b.src = win.id WHERE a.src <> b.dst) GROUP BY src, dst"
query("t3_reduced", sql.with_graph("event_chain", f"{_RELAY} {_BYPASS}"))(lambda s, d: reduce_graph(_g(s, d, "event_chain"), rules=(3,), rounds=1, policy=W.add).edges.select("src", "dst", "w"))
query("t3_winners_round1", sql.with_graph("word_adjacency", f"{_RELAY} SELECT id FROM win"))(lambda s, d: (lambda g: (lambda p: p.edits.join(arbitrate(p, rounds=1), "prio", "left_semi").select(F.col("v").alias("id")))(rules.bypass_relay(g, rules.first_match(g, (3,), 1000))))(_g(s, d, "word_adjacency")))
query("t3_chain_whole", sql.with_graph("event_chain", """, r AS MATERIALIZED (SELECT id FROM deg WHERE ind = 1 AND outd = 1), c(head, pos, w, n) AS (
    SELECT src, dst, w, 1 FROM e WHERE src NOT IN (SELECT id FROM r) AND dst IN (SELECT id FROM r)
    UNION ALL SELECT head, e.dst, c.w + e.w, n + 1 FROM c JOIN e ON e.src = c.pos WHERE c.pos IN (SELECT id FROM r))
    SELECT head, pos AS tail, w, (n - 1)::BIGINT n FROM c WHERE pos NOT IN (SELECT id FROM r)""", True))(lambda s, d: rules.relay_chains(_g(s, d, "event_chain")).selectExpr("head", "tail", "w", "cast(n as bigint) n"))
_HUB = ", hub AS (SELECT id FROM deg ORDER BY ind DESC, id LIMIT 1), m AS MATERIALIZED (SELECT src id FROM e JOIN hub ON dst = hub.id)"
_ABSORB = f"""{_HUB} SELECT src, dst, min(w) w FROM (
    SELECT src, dst, w FROM e WHERE src NOT IN (SELECT id FROM m) AND dst NOT IN (SELECT id FROM m)
    UNION ALL SELECT a.src, hub.id, a.w + b.w FROM hub, e a JOIN m ON a.dst = m.id JOIN e b ON b.src = m.id WHERE b.dst = hub.id AND a.src <> hub.id AND a.src NOT IN (SELECT id FROM m)
    UNION ALL SELECT hub.id, e.dst, 9999.0 FROM hub, e JOIN m ON e.src = m.id WHERE e.dst <> hub.id AND e.dst NOT IN (SELECT id FROM m)) GROUP BY src, dst"""


@query("t4_reduced", sql.with_graph("supply_loop", _ABSORB))
def _t4(s, d):
    g = _g(s, d, "supply_loop")
    top = G.degrees(g).orderBy(F.desc("ind"), "id").limit(1).select("id", F.lit(4).alias("rule"), "ind")
    p = rules.absorb_feeders(g, top)
    edits = p.edits.join(arbitrate(p), "prio", "left_semi")
    lost = p.claims.select("src", "dst").distinct()
    kept = g.edges.join(lost, ["src", "dst"], "left_anti")
    policy = W.WeightPolicy("test", lambda a, b: a + b, lambda a, b: a + b, lambda w: F.lit(9999.0))
    return kept.union(absorbed_edges(g, edits, policy).select("src", "dst", "w")).groupBy("src", "dst").agg(F.min("w").alias("w"))


@query("t5_dropped_have_detours", "SELECT 0::BIGINT AS without_detour, 1 AS some")
def _t5(s, d):
    """No edge that rule 5 dropped is without a detour in the reduced graph."""
    g = _g(s, d, "near_vectors")
    r = reduce_graph(g, Budget.erp(50), rules=(5,))
    lost = g.edges.select("src", "dst").join(r.edges.select("src", "dst"), ["src", "dst"], "left_anti").persist()
    two = r.edges.select(F.col("src").alias("v"), F.col("dst").alias("u")).join(r.edges.select(F.col("src").alias("u"), F.col("dst").alias("w")), "u").select(F.col("v").alias("src"), F.col("w").alias("dst")).distinct()
    return s.createDataFrame([(lost.join(two, ["src", "dst"], "left_anti").count(), int(lost.count() > 0))], "without_detour long, some int")


query("page_links_vanish", "SELECT 0::BIGINT AS m_reduced")(lambda s, d: reduce_graph(_g(s, d, "page_links"), rules=(1, 2)).edges.agg(F.count("*").alias("m_reduced")))


# Weights of the edges that stand for bypassed vertices.
for _p, _f in (("sum", "a.w + b.w"), ("min", "least(a.w, b.w)"), ("max", "greatest(a.w, b.w)"), ("unit", "1.0::DOUBLE")):
    query(f"weights_{_p}", sql.with_graph("trade_loop", f" SELECT a.src, b.dst, {_f} w FROM deg JOIN e a ON a.dst = deg.id JOIN e b ON b.src = deg.id WHERE ind = 1 AND outd = 1 AND a.src <> b.dst"))(
        lambda s, d, p=_p: (lambda g: relay_edges(g, rules.bypass_relay(g, rules.first_match(g, (3,), 1000)).edits, W.POLICIES[p]).select("src", "dst", "w"))(_g(s, d, "trade_loop")))
for _p, _in, _out in (("equal", "a.w", "e.w"), ("inf", "a.w", "-1.0"), ("path_safe", "a.w + b.w", "-1.0"), ("width_safe", "least(a.w, b.w)", "0.0")):
    _best = "max" if _p == "width_safe" else "min"
    query(f"weights_{_p}", sql.with_graph("supply_loop", f"""{_HUB} SELECT src, dst, {_best}(w)::DOUBLE w FROM (
        SELECT a.src, hub.id dst, {_in} w FROM hub, e a JOIN m ON a.dst = m.id JOIN e b ON b.src = m.id WHERE b.dst = hub.id AND a.src <> hub.id AND a.src NOT IN (SELECT id FROM m)
        UNION ALL SELECT hub.id, e.dst, {_out} FROM hub, e JOIN m ON e.src = m.id WHERE e.dst <> hub.id AND e.dst NOT IN (SELECT id FROM m)) GROUP BY src, dst"""))(
        lambda s, d, p="blocked" if _p == "inf" else _p: (lambda g: absorbed_edges(g, rules.absorb_feeders(g, G.degrees(g).orderBy(F.desc("ind"), "id").limit(1).withColumn("rule", F.lit(4))).edits, W.POLICIES[p]).select("src", "dst", F.when(F.col("w") == float("inf"), -1.0).otherwise(F.col("w")).alias("w")))(_g(s, d, "supply_loop")))

# Guarantees.
@query("guarantee_matrix", "SELECT rule, true AS allowed FROM (VALUES (1), (2), (3), (4), (5), (6)) t(rule)")
def _observed(s, d):
    """Whether each rule's observed effects on a graph are among those the matrix allows."""

    def case(r: int) -> tuple[int, bool]:
        g = _g(s, d, "near_vectors" if r == 5 else "event_chain" if r == 3 else "nation_flow" if r in (4, 6) else "trade_loop")
        red = reduce_graph(g, Budget.erp(70) if r > 4 else Budget.all(), rules=(r,), hub_threshold=5)
        seen = {x.property: x.occurred for x in guarantees.observe(g, red).collect()}
        return r, all(not seen[p] or v != "no" for p, v in zip(guarantees.PROPERTIES, guarantees.MATRIX[r]))

    return s.createDataFrame(at_once(case, range(1, 7)), "rule int, allowed boolean")


# Shortest and widest paths.
def _sssp(form: str, graph: str, how: str, **options) -> Query:
    def run(s, d):
        g = _g(s, d, graph)
        p = programs.sssp(_source(g), form, bound=programs.length_bound(g))
        if how == "base":
            return _finite(run_program(g, p, mode=options.get("mode", "frontier")).values)
        rest = {k: v for k, v in options.items() if k != "budget"}
        return _finite(two_phase(g, p, options.get("budget", Budget.erp(50)), **rest).values)

    return run


query("sssp_base", sql.sssp("basket"))(_sssp("self", "basket", "base"))
query("sssp_sweep_base", sql.sssp("supply_loop"))(_sssp("self", "supply_loop", "base", mode="sweep"))
query("sssp_in_base", sql.sssp("basket"))(_sssp("in", "basket", "base"))
query("sssp_two_phase", sql.sssp("basket"))(_sssp("self", "basket", "two", rules=(1, 2, 3, 4, 5, 6), hub_threshold=15))
query("sssp_trade_two_phase", sql.sssp("trade_loop"))(_sssp("self", "trade_loop", "two", budget=Budget.all(), rules=(1, 2, 3)))
query("sssp_hubs_two_phase", sql.sssp("supply_loop"))(_sssp("self", "supply_loop", "two", rules=(1, 2, 3, 4, 6), hub_threshold="auto"))
query("sssp_in_two_phase", sql.sssp("basket"))(_sssp("in", "basket", "two", rules=(4, 6), hub_threshold=15, policy=W.equal))
query("sssp_early_stop", sql.sssp("basket"))(_sssp("self", "basket", "two", rules=(6,), hub_threshold=15, phase1_stop=Stop.iters(2)))
query("sssp_ignore_new", sql.sssp("supply_loop"))(_sssp("self", "supply_loop", "two", rules=(4,), hub_threshold="auto", ignore_new_edges=True, policy=W.equal))
query("sswp_base", sql.sswp("basket"))(lambda s, d: (lambda g: _finite(run_program(g, programs.sswp(_source(g))).values))(_g(s, d, "basket")))
query("sswp_two_phase", sql.sswp("basket"))(lambda s, d: (lambda g: _finite(two_phase(g, programs.sswp(_source(g)), Budget.erp(50), rules=(3, 4, 5, 6), hub_threshold=15).values))(_g(s, d, "basket")))
query("sssp_form_comparison", "SELECT form, policy, exact FROM (VALUES ('self', 'equal', false), ('self', 'path_safe', true), ('in', 'equal', true), ('in', 'path_safe', true)) t(form, policy, exact)")(
    lambda s, d: _forms(s))


def _forms(s: SparkSession) -> DataFrame:
    """Both forms under two weight policies on a crafted graph where feeders are absorbed."""
    e = [(10, 4, 1), (4, 1, 2), (5, 2, 3), (1, 9, 1), (2, 9, 1), (3, 9, 1), (1, 2, 7), (3, 6, 4), (9, 7, 1), (6, 4, 1), (7, 5, 1)]
    g = G.Graph.of(s.createDataFrame([(a, b, float(w)) for a, b, w in e], "src long, dst long, w double")).persist()
    truth = run_program(g, programs.sssp(10)).values
    rows = []
    for form in ("self", "in"):
        for policy in ("equal", "path_safe"):
            r = two_phase(g, programs.sssp(10, form, bound=programs.length_bound(g)), Budget.all(), rules=(4,), hub_threshold=2, policy=W.POLICIES[policy])
            rows.append((form, policy, measures.max_abs_diff(r.values, truth) == 0))
    return s.createDataFrame(rows, "form string, policy string, exact boolean")


# Components.
query("cc_base", sql.cc("doc_copies"))(lambda s, d: run_program(_g(s, d, "doc_copies"), programs.cc()).values)
query("cc_dialogue_base", sql.cc("dialogue"))(lambda s, d: run_program(_g(s, d, "dialogue"), programs.cc()).values)
query("cc_two_phase", sql.cc("trade_loop"))(lambda s, d: two_phase(_g(s, d, "trade_loop"), programs.cc(), Budget.all(), rules=(1, 2, 3)).values)
query("cc_jump", sql.cc("event_chain"))(lambda s, d: programs.cc_jump(_g(s, d, "event_chain")))
query("op_component_sizes", f"WITH c AS ({sql.cc('dialogue')}) SELECT val, count(*) n FROM c GROUP BY val")(lambda s, d: G.component_sizes(programs.cc_jump(_g(s, d, "dialogue"))))


# Ranks.
def _round(df: DataFrame, digits: int = 5) -> DataFrame:
    return df.select("id", F.round("val", digits).alias("val"))


query("pr_base", sql.pagerank("basket", 60, digits=5))(lambda s, d: _round(run_program(_g(s, d, "basket"), programs.pagerank(tol=1e-11)).values))
query("pr_two_phase", sql.pagerank("basket", 60, digits=5))(lambda s, d: _round(two_phase(_g(s, d, "basket"), programs.pagerank(tol=1e-11), Budget.erp(50), rules=(4, 5, 6), hub_threshold=15).values))
query("pr_early_stop", sql.pagerank("nation_flow", 60, digits=5))(lambda s, d: _round(two_phase(_g(s, d, "nation_flow"), programs.pagerank(tol=1e-11), Budget.erp(60), rules=(6,), hub_threshold=5, phase1_stop=Stop.delta_below(1e-2)).values))
query("pr_printed_k3", sql.pagerank("near_vectors", 3, False, 8))(lambda s, d: _round(run_program(_g(s, d, "near_vectors"), programs.pagerank(normalize=False, max_iter=3)).values, 8))
query("pr_delta", sql.pagerank("basket", 60, digits=5))(lambda s, d: _round(programs.pagerank_delta(_g(s, d, "basket"), tol=1e-11, start=1.0)))


# Colours and communities.
def _colours(s, d, graph, two=False):
    g = _g(s, d, graph)
    p = programs.coloring(programs.colour_ranks(g).persist())
    if two:
        return two_phase(g, p, Budget.erp(60), rules=(4, 5, 6), hub_threshold=12).values
    return run_program(g, p).values


query("gc_priority", sql.coloring("near_vectors", 60))(lambda s, d: _colours(s, d, "near_vectors"))
query("gc_two_phase", sql.coloring("near_vectors", 60))(lambda s, d: _colours(s, d, "near_vectors", True))


@query("gc_conflict_valid", "SELECT 0::BIGINT AS conflicts, true AS few")
def _gc_conflict(s, d):
    g = _g(s, d, "near_vectors")
    v = run_program(g, programs.conflict_coloring(programs.colour_ranks(g).persist())).values
    got = measures.coloring_validity(g, v)
    most = G.undirected(g.edges).select("src", "dst").distinct().groupBy("src").count().agg(F.max("count")).first()[0] or 0
    return s.createDataFrame([(got["conflicts"], got["colours"] <= most + 1)], "conflicts long, few boolean")


query("cd_base_k", sql.communities("near_vectors", 5))(lambda s, d: run_program(_g(s, d, "near_vectors"), programs.communities(max_iter=5)).values)
query("cd_base_histogram", sql.with_graph("nation_flow", " SELECT dst id, count(*)::BIGINT labels FROM (SELECT src, dst FROM e UNION SELECT dst, src FROM e) GROUP BY dst"))(lambda s, d: (lambda g: programs.label_histogram(g, g.vertices.select("id", F.col("id").alias("val"))).select("id", F.size("histogram").cast("long").alias("labels")))(_g(s, d, "nation_flow")))


@query("cd_two_phase_error")
def _cd_error(s, d):
    g = _g(s, d, "near_vectors")
    p = programs.communities()
    full = Prepared(g, p)
    base, *runs = at_once(lambda e: run_program(g, p, prepared=full) if e is None else two_phase(g, p, Budget.erp(e), rules=(4, 5, 6), hub_threshold=12, prepared=full), (None, 75, 50, 30))
    rows = at_once(lambda r: (r.reduced.stats["requested_erp"] * 1.0, r.reduced.stats["actual_erp"], measures.relative_error(r.values, base.values), measures.comembership_error(g, r.values, base.values)), runs)
    full.close()
    return s.createDataFrame(rows, "requested double, actual double, relative_error double, comembership_error double")


# Warm start and the unified store, with a reduction that SQL can repeat (origins and terminals).
_R12 = ", z AS MATERIALIZED (SELECT id FROM deg WHERE (ind = 0 AND outd > 0) OR (outd = 0 AND ind > 0)), e2 AS MATERIALIZED (SELECT * FROM e WHERE src NOT IN (SELECT id FROM deg WHERE ind = 0) AND dst NOT IN (SELECT id FROM deg WHERE outd = 0))"


def _r12(s, d):
    g = _g(s, d, "trade_loop")
    return g, reduce_graph(g, rules=(1, 2))


query("seeds_phase2", sql.with_graph("trade_loop", f"{_R12} SELECT dst id FROM (SELECT * FROM e EXCEPT SELECT * FROM e2) UNION SELECT id FROM z"))(lambda s, d: (lambda p: seeds(*p, programs.sssp(0)))(_r12(s, d)))
query("map_results", sql.with_graph("trade_loop", f"{_R12} SELECT id, CASE WHEN id IN (SELECT id FROM z) THEN 1.0 ELSE 7.0 END::DOUBLE val FROM v"))(lambda s, d: (lambda g, r: map_results(r.vertices.select("id", F.lit(7.0).alias("val")), g, r, programs.pagerank()))(*_r12(s, d)))
query("unified_graph", sql.with_graph("trade_loop", f"{_R12} SELECT e.src, e.dst, e.w w_full, e2.w w_red, true in_full, e2.src IS NOT NULL in_red FROM e LEFT JOIN e2 USING (src, dst)"))(lambda s, d: unify(*_r12(s, d)))
query("unified_views", sql.with_graph("trade_loop", f"{_R12} SELECT 'full' part, count(*) n FROM e UNION ALL SELECT 'reduced', count(*) FROM e2"))(lambda s, d: (lambda u: view(u, "full").agg(F.lit("full").alias("part"), F.count("*").alias("n")).union(view(u, "reduced").agg(F.lit("reduced"), F.count("*"))))(unify(*_r12(s, d)).persist()))
query("erp_actual", sql.with_graph("trade_loop", f"{_R12} SELECT round(100.0 * (SELECT count(*) FROM e2) / (SELECT count(*) FROM e), 6)::DOUBLE erp, round((SELECT count(*) FROM v WHERE id NOT IN (SELECT id FROM z)) / (SELECT count(*) FROM v), 6)::DOUBLE vertex_share"))(lambda s, d: (lambda r: s.createDataFrame([(round(measures.erp(r), 6), round(measures.vertex_share(r), 6))], "erp double, vertex_share double"))(_r12(s, d)[1]))
query("new_edge_share", sql.with_graph("event_chain", f"{_RELAY}, x AS ({_BYPASS}) SELECT round((SELECT count(*) FROM x ANTI JOIN e USING (src, dst)) / (SELECT count(*) FROM x), 6)::DOUBLE share"))(lambda s, d: (lambda g: s.createDataFrame([(round(measures.new_edge_share(g, reduce_graph(g, rules=(3,), rounds=1, policy=W.add)), 6),)], "share double"))(_g(s, d, "event_chain")))
query("edit_summary", sql.with_graph("trade_loop", ", n AS (SELECT (SELECT count(*) FROM deg WHERE ind = 0 AND outd > 0) a, (SELECT count(*) FROM deg WHERE outd = 0 AND ind > 0) b, (SELECT count(*) FROM e WHERE src IN (SELECT id FROM deg WHERE ind = 0)) x, (SELECT count(*) FROM e WHERE src NOT IN (SELECT id FROM deg WHERE ind = 0) AND dst IN (SELECT id FROM deg WHERE outd = 0)) y) SELECT * FROM (SELECT 1 AS rule, a::BIGINT edits, x::BIGINT saved FROM n UNION ALL SELECT 2, b, y FROM n) WHERE edits > 0"))(lambda s, d: measures.edit_summary(_r12(s, d)[1]).selectExpr("cast(rule as int) rule", "edits", "saved"))
_SWEEPS = 10
_M12 = f"{_R12}, c AS (SELECT (SELECT count(*) FROM e) m, (SELECT count(*) FROM e2) m2)"


@query("eq1_payoff", sql.with_graph("trade_loop", f"{_M12} SELECT k::INT AS refining, {_SWEEPS} * m2 < {_SWEEPS} * m - k * m AS pays FROM c, range({_SWEEPS + 1}) t(k)"))
def _payoff(s, d):
    """Whether a reduction pays if both graphs are swept as often and phase 2 sweeps 0, 1, ... times; a sweep costs its arcs."""
    _, r = _r12(s, d)
    m, m2 = float(r.stats["m"]), float(r.stats["m_reduced"])
    return s.createDataFrame([(k, measures.pays_off({"I": _SWEEPS, "P_G": m, "I1": _SWEEPS, "P_T": m2, "I2": k, "P_G_T": m})) for k in range(_SWEEPS + 1)], "refining int, pays boolean")


@query("eq3_bound", sql.with_graph("trade_loop", f"{_M12} SELECT g / 8 AS gain, 1 - g / 8 AS bound, m2 / m < 1 - g / 8 AS met FROM c, range(9) t(g)"))
def _bound(s, d):
    """For each gain in time, the share of edges that a reduced graph must stay under, and whether one does."""
    _, r = _r12(s, d)
    share = r.stats["m_reduced"] / max(1, r.stats["m"])
    return s.createDataFrame([(g / 8, measures.size_bound(g / 8), share < measures.size_bound(g / 8)) for g in range(9)], "gain double, bound double, met boolean")


query("certified", "SELECT true AS fixpoint, false AS broken")(lambda s, d: (lambda g, p: (lambda v: s.createDataFrame([(certify(g, v, p), certify(g, v.select("id", F.when(F.col("val") > 0, F.col("val") + 1).otherwise(F.col("val")).alias("val")), p))], "fixpoint boolean, broken boolean"))(run_program(g, p).values))(*(lambda g: (g, programs.sssp(_source(g))))(_g(s, d, "nation_flow"))))
