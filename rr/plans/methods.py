"""Queries of the methods' variants and of what they guarantee, with SQL that repeats the reductions round by round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.functions import weights as W
from rr.operators import guarantees, measures, programs, rules
from rr.operators.budget import Budget
from rr.operators.reduce import coarsen_matching, reduce_graph, reduce_random
from rr.operators.superstep import Stop, run_program
from rr.operators.two_phase import two_phase, unify
from rr.plans import graph as G
from rr.plans import greedy, sql
from rr.plans.parallel import at_once
from rr.plans.queries import SQL, _colours, _finite, _g, _r12, _round, _source, _sssp, query

_wg = sql.with_graph
_RELAYS = greedy.choice(greedy.relay_claims("e", "deg"))

# The choice to its end.
query("t3_rounds_full", _wg("event_chain", f", {_RELAYS} {greedy.bypassed('e', 'g_win')}"))(lambda s, d: reduce_graph(_g(s, d, "event_chain"), rules=(3,), policy=W.add).edges.select("src", "dst", "w"))
query("t3_word_bypassed", _wg("word_adjacency", f", {_RELAYS} SELECT v AS id FROM g_win"))(lambda s, d: reduce_graph(_g(s, d, "word_adjacency"), rules=(3,)).removed.select("id"))
query("reduce_edits", _wg("event_chain", f", {_RELAYS} SELECT v FROM g_win ORDER BY p LIMIT 25"))(lambda s, d: reduce_graph(_g(s, d, "event_chain"), Budget.edits(25), rules=(3,)).edits.select("v"))

# Origins and terminals come first; relays that touch their edges are out.
_DEAD = ", z AS MATERIALIZED (SELECT id FROM deg WHERE (ind = 0) <> (outd = 0)), e1 AS MATERIALIZED (SELECT * FROM e WHERE src NOT IN (SELECT id FROM z) AND dst NOT IN (SELECT id FROM z)), near AS MATERIALIZED (SELECT src id FROM e WHERE dst IN (SELECT id FROM z) UNION SELECT dst FROM e WHERE src IN (SELECT id FROM z))"
query("reduce_stage1", _wg("trade_loop", f"{_DEAD}, {greedy.choice(greedy.relay_claims('e', 'deg', where='r.id NOT IN (SELECT id FROM near)'))} {greedy.bypassed('e1', 'g_win')}"))(
    lambda s, d: reduce_graph(_g(s, d, "trade_loop"), rules=(1, 2, 3, 4), aggressive=False, policy=W.add).edges.select("src", "dst", "w"))

_STRICT = """SELECT p, v, x, max(mode) AS mode FROM (
    SELECT md5('42:' || r.id) || ':' || r.id || ':' || r.rule p, r.id v, unnest([e.src, e.dst]) x, CASE WHEN r.rule = 3 THEN 'X' ELSE 'D' END AS mode
    FROM (SELECT id, CASE WHEN ind = 0 THEN 1 WHEN outd = 0 THEN 2 ELSE 3 END AS rule FROM deg WHERE ind = 0 OR outd = 0 OR (ind = 1 AND outd = 1)) r JOIN e ON e.src = r.id OR e.dst = r.id) GROUP BY p, v, x"""
query("reduce_strict", _wg("trade_loop", f", {greedy.choice(_STRICT)}, gone AS MATERIALIZED (SELECT v FROM g_win JOIN deg ON id = v WHERE ind = 0 OR outd = 0), r AS MATERIALIZED (SELECT v FROM g_win ANTI JOIN gone USING (v)), e1 AS MATERIALIZED (SELECT * FROM e WHERE src NOT IN (SELECT v FROM gone) AND dst NOT IN (SELECT v FROM gone)) {greedy.bypassed('e1', 'r')}"))(
    lambda s, d: reduce_graph(_g(s, d, "trade_loop"), rules=(1, 2, 3), interference="vertex", order="vertex", policy=W.add).edges.select("src", "dst", "w"))
query("reduce_passes", _wg("event_chain", f", {_RELAYS}, e2 AS MATERIALIZED ({greedy.bypassed('e', 'g_win')}), deg2 AS MATERIALIZED ({greedy.degrees('e2')}), {greedy.choice(greedy.relay_claims('e2', 'deg2', 43), name='h')} {greedy.bypassed('e2', 'h_win')}"))(
    lambda s, d: reduce_graph(_g(s, d, "event_chain"), rules=(3,), passes=2, policy=W.add).edges.select("src", "dst", "w"))
_CHAIN = """, r AS MATERIALIZED (SELECT id FROM deg WHERE ind = 1 AND outd = 1), c(head, pos, w) AS (
    SELECT src, dst, w FROM e WHERE src NOT IN (SELECT id FROM r) AND dst IN (SELECT id FROM r) UNION ALL SELECT head, e.dst, c.w + e.w FROM c JOIN e ON e.src = c.pos WHERE c.pos IN (SELECT id FROM r))
    SELECT src, dst, min(w) w FROM (SELECT src, dst, w FROM e WHERE src NOT IN (SELECT id FROM r) AND dst NOT IN (SELECT id FROM r) UNION ALL SELECT head, pos, w FROM c WHERE pos NOT IN (SELECT id FROM r) AND head <> pos) GROUP BY src, dst"""
query("reduce_whole_chains", _wg("event_chain", _CHAIN, True))(lambda s, d: reduce_graph(_g(s, d, "event_chain"), rules=(3,), chain="whole", policy=W.add).edges.select("src", "dst", "w"))

# Aggressive rules.
_DETOUR = """, t AS MATERIALIZED (SELECT a.src v, a.dst u, b.dst w FROM e a JOIN e b ON a.dst = b.src JOIN e c ON c.src = a.src AND c.dst = b.dst WHERE a.src <> b.dst),
    t1 AS (SELECT v, w, arg_min(u, md5('42:' || v || ':' || u || ':' || w)) u FROM t GROUP BY v, w),
    t2 AS MATERIALIZED (SELECT v, arg_min(w, md5('42:' || v || ':' || w)) w, arg_min(u, md5('42:' || v || ':' || w)) u FROM t1 GROUP BY v)"""
_P5 = "'5' || md5('42:' || v || ':' || w) || ':' || v || '>' || w || ':5' p, v"
_C5 = f"SELECT {_P5}, v || '>' || w x, 'X' AS mode FROM t2 UNION ALL SELECT {_P5}, v || '>' || u, 'S' FROM t2 UNION ALL SELECT {_P5}, u || '>' || w, 'S' FROM t2 UNION ALL SELECT {_P5}, v || '>' || v, 'X' FROM t2 UNION ALL SELECT {_P5}, w || '>' || w, 'X' FROM t2"
query("t5_reduced", _wg("near_vectors", f"{_DETOUR}, {greedy.choice(_C5)} SELECT src, dst, e.w FROM e ANTI JOIN (SELECT t2.v, t2.w FROM t2 JOIN g_win ON g_win.v = t2.v) k ON k.v = e.src AND k.w = e.dst"))(
    lambda s, d: reduce_graph(_g(s, d, "near_vectors"), Budget.erp(75), rules=(5,)).edges.select("src", "dst", "w"))
_S5 = """, t1 AS (SELECT src v, arg_min(dst, md5('42:' || src || ':' || dst)) w FROM e GROUP BY src),
    t2 AS MATERIALIZED (SELECT v, w, arg_min(u, md5('42:' || v || ':' || u || ':' || w)) u FROM (SELECT t1.v, a.dst u, t1.w FROM t1 JOIN e a ON a.src = t1.v JOIN e b ON b.src = a.dst AND b.dst = t1.w WHERE a.dst <> t1.w) GROUP BY v, w)"""
query("t5_sampled", _wg("near_vectors", f"{_S5}, {greedy.choice(_C5)} SELECT src, dst, e.w FROM e ANTI JOIN (SELECT t2.v, t2.w FROM t2 JOIN g_win ON g_win.v = t2.v) k ON k.v = e.src AND k.w = e.dst"))(
    lambda s, d: reduce_graph(_g(s, d, "near_vectors"), Budget.erp(75), rules=(5,), per_vertex="sample").edges.select("src", "dst", "w"))


def _thinned(graph: str, erp: str, hub: int) -> str:
    """k(src, dst, w): edges left by rule 6 at a budget."""
    share = "('0x' || substr(md5('42:' || src || ':' || dst), 1, 8))::BIGINT / 4294967296.0"
    return f""", h AS MATERIALIZED (SELECT e.*, md5('42:' || src || ':' || dst) hash, {share} share, ind > {hub} hot FROM e JOIN deg ON id = dst),
    n AS (SELECT least(1.0, ceil((SELECT count(*) FROM e) * (1 - {erp} / 100.0))::DOUBLE / greatest(1, (SELECT count(*) FROM h WHERE hot))) rate),
    k AS (SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY dst ORDER BY hash DESC, src DESC) nth FROM h), n WHERE NOT hot OR nth = 1 OR share >= rate)"""


query("t6_reduced", _wg("supply_loop", f"{_thinned('supply_loop', '75.0', 1000)} SELECT src, dst, w FROM k"))(lambda s, d: reduce_graph(_g(s, d, "supply_loop"), Budget.erp(75), rules=(6,)).edges.select("src", "dst", "w"))
query("reduce_erp_grid", " UNION ALL ".join(f"(SELECT {e}.0::DOUBLE requested, * FROM ({_wg('supply_loop', _thinned('supply_loop', f'{e}.0', 20) + ' SELECT count(*) m_reduced FROM k')}))" for e in (75, 70, 60, 50, 40, 30)))(
    lambda s, d: (lambda g: s.createDataFrame([(float(e), reduce_graph(g, Budget.erp(e), rules=(6,), hub_threshold=20).stats["m_reduced"]) for e in (75, 70, 60, 50, 40, 30)], "requested double, m_reduced long"))(_g(s, d, "supply_loop")))
query("t6_under_a_count", _wg("supply_loop", " SELECT id v FROM deg WHERE ind > 20 ORDER BY md5('42:' || id), id LIMIT 7"))(lambda s, d: reduce_graph(_g(s, d, "supply_loop"), Budget.edits(7), rules=(6,), hub_threshold=20).edits.select("v"))
query("t4_candidates_no_threshold", _wg("nation_flow", " SELECT id FROM deg WHERE ind > 0"))(lambda s, d: rules.first_match(_g(s, d, "nation_flow"), (4,), 0).select("id"))
query("t2_candidates", _wg("region_tree", " SELECT id FROM deg WHERE outd = 0 AND ind > 0"))(lambda s, d: rules.first_match(_g(s, d, "region_tree"), (2,), 1000).select("id"))
query("t2_reduced", _wg("region_tree", " SELECT src, dst, w FROM e WHERE dst NOT IN (SELECT id FROM deg WHERE outd = 0)"))(lambda s, d: reduce_graph(_g(s, d, "region_tree"), rules=(2,)).edges.select("src", "dst", "w"))


# A rule of a user's own: of a vertex with three edges out or more, the heaviest goes.
def _heaviest(g: G.Graph, deg: DataFrame, number: int, order: str) -> rules.Proposals:
    busy = g.edges.join(deg.where("outd >= 3").select(F.col("id").alias("src")), "src", "left_semi")
    top = busy.groupBy("src").agg(F.max(F.struct("w", "dst")).alias("t")).select("src", F.col("t.dst").alias("dst"))
    prio = rules.priority(number, F.col("src"), order=order).alias("prio")
    return rules.Proposals(top.select(prio, F.lit(number).cast("byte").alias("rule"), F.col("src").alias("v")), top.select(prio, "src", "dst", F.lit("X").alias("mode")))


HEAVIEST = rules.register_rule("drop_heaviest", _heaviest, ["no", "no", "no", "yes", "no", "maybe"])
query("user_rule", _wg("nation_flow", " SELECT src, dst, w FROM (SELECT e.*, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst DESC) n, outd FROM e JOIN deg ON id = src) WHERE n > 1 OR outd < 3"))(lambda s, d: reduce_graph(_g(s, d, "nation_flow"), rules=(HEAVIEST,)).edges.select("src", "dst", "w"))
query("user_rule_two_phase", sql.sssp("nation_flow"))(lambda s, d: (lambda g: _finite(two_phase(g, programs.sssp(_source(g)), Budget.all(), rules=(HEAVIEST,)).values))(_g(s, d, "nation_flow")))

# Guarantees.
_VERDICTS = ("SELECT rule::INT AS rule, property, verdict FROM (SELECT unnest(string_split('V-ADD V-SUB E-ADD E-SUB C-MERGE C-SPLIT', ' ')) property, unnest(string_split(v, ' ')) verdict, rule FROM (VALUES "
      "(1, 'no yes no yes no maybe'), (2, 'no yes no yes no maybe'), (3, 'no yes yes yes no no'), (4, 'no yes yes yes no no'), (5, 'no no no yes no no'), (6, 'no no no yes no maybe')) t(rule, v))")


@query("guarantee_table", f"""WITH e AS MATERIALIZED ({sql.EDGES['trade_loop']}), f AS MATERIALIZED ({sql.EDGES['nation_flow']}),
    deg AS MATERIALIZED ({greedy.degrees('e')}), degf AS MATERIALIZED ({greedy.degrees('f')}),
    found AS (SELECT (CASE WHEN ind = 0 THEN 1 WHEN outd = 0 THEN 2 ELSE 3 END)::INT AS rule, count(*) n FROM deg WHERE ind = 0 OR outd = 0 OR (ind = 1 AND outd = 1) GROUP BY 1
        UNION ALL SELECT r::INT, (SELECT count(*) FROM degf WHERE ind > 5) FROM (VALUES (4), (6)) t(r)
        UNION ALL SELECT 5, (SELECT count(*) FROM f c WHERE EXISTS (SELECT 1 FROM f a JOIN f b ON a.dst = b.src WHERE a.src = c.src AND b.dst = c.dst)))
    SELECT t.rule, property, verdict, coalesce(n, 0)::BIGINT candidates FROM ({_VERDICTS}) t LEFT JOIN found ON found.rule = t.rule""")
def _guarantees(s, d):
    """The verdicts beside how many vertices (rule 5: edges) of a graph the rule could be applied to."""
    g, f = _g(s, d, "trade_loop"), _g(s, d, "nation_flow")
    found = rules.first_match(g, (1, 2, 3), 0).groupBy("rule").agg(F.count("*").alias("n"))
    hubs = rules.first_match(f, (4,), 5).agg(F.count("*").alias("n"))
    found = found.union(hubs.select(F.lit(4), "n")).union(hubs.select(F.lit(6), "n")).union(G.detours(f.edges).select("v", "w").distinct().agg(F.count("*").alias("n")).select(F.lit(5), "n"))
    return guarantees.table(s).join(found, "rule", "left").select("rule", "property", "verdict", F.coalesce("n", F.lit(0)).alias("candidates"))


_OCC = "SELECT '{0}' AS property, {1} AS occurred"


def _effects(*cases: str) -> str:
    return " UNION ALL ".join(_OCC.format(p, c) for p, c in zip(guarantees.PROPERTIES, cases))


query("observed_origins", _wg("trade_loop", f", z AS (SELECT id FROM deg WHERE ind = 0), k AS MATERIALIZED (SELECT * FROM e WHERE src NOT IN (SELECT id FROM z)) SELECT * FROM ({_effects('false', '(SELECT count(*) FROM z) > 0', 'false', '(SELECT count(*) FROM k) < (SELECT count(*) FROM e)', 'false', 'NULL')}) WHERE occurred IS NOT NULL"))(
    lambda s, d: (lambda g: guarantees.observe(g, reduce_graph(g, rules=(1,))).where("property <> 'C-SPLIT'"))(_g(s, d, "trade_loop")))
_MADE = "SELECT a.src, b.dst, a.w w1, b.w w2, a.w + b.w w, g_win.v via FROM g_win JOIN e a ON a.dst = g_win.v JOIN e b ON b.src = g_win.v WHERE a.src <> b.dst"
query("created_edges", _wg("event_chain", f", {_RELAYS} {_MADE}"))(lambda s, d: reduce_graph(_g(s, d, "event_chain"), rules=(3,), policy=W.add).made.select("src", "dst", "w1", "w2", "w", "via"))
query("created_weights_hold", "SELECT policy, 0::BIGINT AS broken FROM (VALUES ('sum'), ('min'), ('max'), ('path_safe'), ('width_safe'), ('equal')) t(policy)")(
    lambda s, d: (lambda g: s.createDataFrame([(p, guarantees.weights_broken(reduce_graph(g, rules=(3, 4), hub_threshold=20, policy=W.POLICIES[p]), W.POLICIES[p])) for p in ("sum", "min", "max", "path_safe", "width_safe", "equal")], "policy string, broken long"))(_g(s, d, "nation_flow")))


def _closure(name: str) -> str:
    return _wg(name, ", c(a, b) AS (SELECT src, dst FROM e UNION SELECT c.a, e.dst FROM c JOIN e ON e.src = c.b) SELECT count(*) pairs, 0::BIGINT lost FROM c WHERE a <> b", True)


@query("paths_preserved_shortcuts", _closure("near_vectors"))
def _paths5(s, d):
    """Pairs of vertices joined by a path, and how many of them rule 5 parts."""
    g = _g(s, d, "near_vectors")
    return guarantees.parted(g, reduce_graph(g, Budget.erp(75), rules=(5,)).edges)


@query("paths_preserved_relays", _wg("dialogue", f", {_RELAYS}, c(a, b) AS (SELECT src, dst FROM e UNION SELECT c.a, e.dst FROM c JOIN e ON e.src = c.b) SELECT count(*) pairs, 0::BIGINT lost FROM c WHERE a <> b AND a NOT IN (SELECT v FROM g_win) AND b NOT IN (SELECT v FROM g_win)", True))
def _paths3(s, d):
    """Pairs of survivors joined by a path in the full graph, and how many of them rule 3 parts."""
    g = _g(s, d, "dialogue")
    r = reduce_graph(g, rules=(3,), policy=W.add)
    keep = r.vertices.select("id")
    before = guarantees.reachable_pairs(g.edges).join(keep.withColumnRenamed("id", "a"), "a", "left_semi").join(keep.withColumnRenamed("id", "b"), "b", "left_semi")
    return before.join(guarantees.reachable_pairs(r.edges).withColumn("there", F.lit(1)), ["a", "b"], "left").agg(F.count("*").alias("pairs"), F.count_if(F.col("there").isNull()).alias("lost"))


query("bounds_on_survivors", "SELECT true AS lengths, true AS widths")(lambda s, d: (lambda g: s.createDataFrame([tuple(at_once(lambda c: _bounds(g, *c), ((programs.sssp(_source(g)), True), (programs.sswp(_source(g)), False))))], "lengths boolean, widths boolean"))(_g(s, d, "basket")))


def _bounds(g, p, low: bool) -> bool:
    r = two_phase(g, p, Budget.erp(60), rules=(4, 5, 6), hub_threshold=30)
    return guarantees.bounds_hold(r.values, r.phase1.values, low)


_PROGRAMS, _POLICIES = ("sssp_self", "sssp_in", "sswp_self", "cc", "pagerank", "coloring", "communities"), ("equal", "path_safe", "width_safe", "unit")


@query("recoverability", _wg("trade_loop", """, u AS MATERIALIZED (SELECT count(*) FILTER (ind = 1 AND outd = 1) > 0 relay, count(*) FILTER (ind > 100 AND outd > 0) > 0 hub FROM deg), x AS (
    SELECT program, last_rule, policy, relay AS three, hub AND last_rule >= 4 AS four FROM u, (VALUES ('sssp_self'), ('sssp_in'), ('sswp_self'), ('cc'), ('pagerank'), ('coloring'), ('communities')) a(program), (VALUES (3), (4), (6)) b(last_rule), (VALUES ('equal'), ('path_safe'), ('width_safe'), ('unit')) c(policy))
    SELECT program, last_rule, policy, CASE
    WHEN program = 'communities' THEN 'approximate' WHEN program IN ('cc', 'pagerank', 'coloring') THEN 'exact'
    WHEN program = 'sssp_in' THEN CASE WHEN four THEN 'exact_if' ELSE 'exact' END
    WHEN program = 'sssp_self' THEN CASE WHEN (NOT three OR policy IN ('path_safe', 'equal')) AND (NOT four OR policy = 'path_safe') THEN 'exact' ELSE 'approximate' END
    ELSE CASE WHEN (NOT three AND NOT four) OR policy = 'width_safe' THEN 'exact' ELSE 'approximate' END END AS verdict FROM x"""))
def _recoverability(s, d):
    """What phase 2 recovers after rules 1 to r: those of them that some vertex of a graph meets."""
    there = {r.rule for r in rules.first_match(_g(s, d, "trade_loop"), (1, 2, 3, 4), 100).select("rule").distinct().collect()} | {5, 6}
    return s.createDataFrame([(p, r, w, programs.recoverability(p, there & set(range(1, r + 1)), w)) for p in _PROGRAMS for r in (3, 4, 6) for w in _POLICIES], "program string, last_rule int, policy string, verdict string")


# Runs.
query("sssp_carry", sql.sssp("nation_flow"))(lambda s, d: (lambda g: _finite(two_phase(g, programs.sssp(_source(g), "in", bound=programs.length_bound(g)), Budget.all(), rules=(3, 4), hub_threshold=5, policy=W.path_safe, map_rule="carry").values))(_g(s, d, "nation_flow")))
query("sssp_unified", sql.sssp("trade_loop"))(_sssp("self", "trade_loop", "two", budget=Budget.all(), rules=(1, 2, 3), unified=True))
query("sssp_cold_start", sql.sssp("basket"))(lambda s, d: (lambda g, p: _finite(run_program(g, p, init=p.start(g), seeds=g.vertices.select("id")).values))(*(lambda g: (g, programs.sssp(_source(g))))(_g(s, d, "basket"))))
query("sssp_updated_below", sql.sssp("basket"))(_sssp("self", "basket", "two", rules=(6,), hub_threshold=15, phase1_stop=Stop.updated_below(0.3)))
query("sssp_whole_chains", sql.sssp("trade_loop"))(_sssp("self", "trade_loop", "two", budget=Budget.all(), rules=(1, 2, 3), chain="whole"))
query("sswp_in_base", sql.sswp("basket"))(lambda s, d: (lambda g: _finite(run_program(g, programs.sswp(_source(g), "in")).values))(_g(s, d, "basket")))
query("cc_hubs_two_phase", sql.cc("supply_loop"))(lambda s, d: two_phase(_g(s, d, "supply_loop"), programs.cc(), Budget.erp(50), hub_threshold="auto", per_vertex="sample").values)
query("pr_carry", sql.pagerank("nation_flow", 60, digits=5))(lambda s, d: _round(two_phase(_g(s, d, "nation_flow"), programs.pagerank(tol=1e-11), Budget.all(), rules=(4,), hub_threshold=5, map_rule="carry").values, 5))
_E12 = ", x AS (SELECT min(src) id FROM e), z AS MATERIALIZED (SELECT id FROM deg WHERE ((ind = 0) <> (outd = 0)) AND id NOT IN (SELECT id FROM x) AND id NOT IN (SELECT src FROM e JOIN x ON dst = x.id UNION SELECT dst FROM e JOIN x ON src = x.id)), e2 AS MATERIALIZED (SELECT * FROM e WHERE src NOT IN (SELECT id FROM z) AND dst NOT IN (SELECT id FROM z))"
query("phase1_only", _wg("trade_loop", f"""{_E12}, d(id, val) USING KEY (id) AS (SELECT id, 0.0::DOUBLE FROM x
    UNION SELECT e2.dst, min(d.val + e2.w) FROM d JOIN e2 ON e2.src = d.id LEFT JOIN recurring.d r ON r.id = e2.dst GROUP BY e2.dst HAVING min(d.val + e2.w) < coalesce(min(r.val), 'infinity'::DOUBLE))
    SELECT v.id, coalesce(d.val, -1.0) AS val FROM v LEFT JOIN d ON v.id = d.id""", True))(_sssp("self", "trade_loop", "two", budget=Budget.all(), rules=(1, 2), skip_refine=True))

# Baselines.
query("random_baseline", _wg("basket", " SELECT src, dst, w FROM e WHERE ('0x' || substr(md5('42:' || src || ':' || dst), 1, 8))::BIGINT / 4294967296.0 < 0.5"))(lambda s, d: reduce_random(_g(s, d, "basket"), 50).edges.select("src", "dst", "w"))
query("random_two_phase", sql.sssp("basket"))(lambda s, d: (lambda g: _finite(two_phase(g, programs.sssp(_source(g)), Budget(), reduced=reduce_random(g, 50)).values))(_g(s, d, "basket")))
_MATCH = """, p AS MATERIALIZED (SELECT DISTINCT least(src, dst) a, greatest(src, dst) b FROM e), h AS MATERIALIZED (SELECT a, b, md5('42:' || a || ':' || b) h FROM p),
    pick AS MATERIALIZED (SELECT x, arg_min(a || ':' || b, h) m FROM (SELECT unnest([a, b]) x, a, b, h FROM h) GROUP BY x),
    pair AS MATERIALIZED (SELECT split_part(m, ':', 1)::BIGINT hub, split_part(m, ':', 2)::BIGINT member FROM pick GROUP BY m HAVING count(*) = 2)
    SELECT s AS src, t AS dst, min(w) w FROM (SELECT coalesce(i.hub, src) s, coalesce(j.hub, dst) t, w FROM e LEFT JOIN pair i ON i.member = src LEFT JOIN pair j ON j.member = dst) WHERE s <> t GROUP BY s, t"""
query("matching_coarsened", _wg("basket", _MATCH))(lambda s, d: coarsen_matching(_g(s, d, "basket"), W.func(F.least, "keep")).edges.select("src", "dst", "w"))
query("matching_two_phase", sql.cc("trade_loop"))(lambda s, d: (lambda g: two_phase(g, programs.cc(), Budget(), reduced=coarsen_matching(g)).values)(_g(s, d, "trade_loop")))
query("separate_stores", _wg("event_chain", f", {_RELAYS}, x AS MATERIALIZED ({greedy.bypassed('e', 'g_win')}) SELECT (SELECT count(*) FROM e) + (SELECT count(*) FROM x) AS separate, (SELECT count(*) FROM e FULL JOIN x ON e.src = x.src AND e.dst = x.dst) AS unified"))(
    lambda s, d: (lambda g, r: s.createDataFrame([(r.stats["m"] + r.stats["m_reduced"], unify(g, r).count())], "separate long, unified long"))(*(lambda g: (g, reduce_graph(g, rules=(3,), policy=W.add)))(_g(s, d, "event_chain"))))
query("memory_ratio", _wg("event_chain", f", {_RELAYS}, x AS MATERIALIZED ({greedy.bypassed('e', 'g_win')}) SELECT round((SELECT count(*) FROM e FULL JOIN x ON e.src = x.src AND e.dst = x.dst) / (SELECT count(*) FROM e), 6) AS unified, round(1 + (SELECT count(*) FROM x) / (SELECT count(*) FROM e), 6) AS separate"))(
    lambda s, d: (lambda m: s.createDataFrame([(round(m["unified"], 6), round(m["separate"], 6))], "unified double, separate double"))(measures.memory_ratio(*(lambda g: (g, reduce_graph(g, rules=(3,), policy=W.add)))(_g(s, d, "event_chain")))))

# Undirected input: every edge stored once.
_UN = ", ue AS MATERIALIZED (SELECT least(src, dst) src, greatest(src, dst) dst, min(w) w FROM e GROUP BY 1, 2), ud AS MATERIALIZED (SELECT id, count(*) d FROM (SELECT src id FROM ue UNION ALL SELECT dst FROM ue) GROUP BY id)"


def _undirected(s, d, name) -> G.Graph:
    return G.Graph.of(G.reverse(_g(s, d, name).edges), directed=False).persist()


query("undirected_pendants", _wg("trade_loop", f"{_UN} SELECT src, dst, w FROM ue WHERE src NOT IN (SELECT id FROM ud WHERE d = 1) AND dst NOT IN (SELECT id FROM ud WHERE d = 1)"))(lambda s, d: reduce_graph(_undirected(s, d, "trade_loop"), rules=(1,)).edges.select("src", "dst", "w"))
_C2 = "SELECT '3' || md5('42:' || ud.id) || ':' || ud.id || ':3' p, ud.id v, src || '>' || dst x, 'X' AS mode FROM ud JOIN ue ON src = ud.id OR dst = ud.id WHERE d = 2"
_B2 = """SELECT src, dst, min(w) w FROM (SELECT src, dst, w FROM ue WHERE src NOT IN (SELECT v FROM g_win) AND dst NOT IN (SELECT v FROM g_win)
    UNION ALL SELECT least(a, b), greatest(a, b), t FROM (SELECT v, min(o) a, max(o) b, sum(w) t FROM (SELECT g_win.v, CASE WHEN src = g_win.v THEN dst ELSE src END o, w FROM g_win JOIN ue ON src = g_win.v OR dst = g_win.v) GROUP BY v) WHERE a <> b) GROUP BY src, dst"""
query("undirected_bypass", _wg("event_chain", f"{_UN}, {greedy.choice(_C2)} {_B2}"))(lambda s, d: reduce_graph(_undirected(s, d, "event_chain"), rules=(3,), policy=W.add).edges.select("src", "dst", "w"))
query("undirected_cc_two_phase", sql.cc("trade_loop"))(lambda s, d: two_phase(_undirected(s, d, "trade_loop"), programs.cc(), Budget.erp(60), hub_threshold=20).values)
query("undirected_colours", sql.coloring("near_vectors", 60))(lambda s, d: (lambda g, full: run_program(g, programs.coloring(programs.colour_ranks(full).persist())).values)(_undirected(s, d, "near_vectors"), _g(s, d, "near_vectors")))
assert SQL and _colours and _r12  # registered beside those of the queries module
