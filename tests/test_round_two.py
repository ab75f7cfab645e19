"""Findings of the second round."""

import datetime
import os
import threading

import __spark_entry__
from rr.operators import guarantees, programs
from rr.plans import queries as core
from rr.plans.graph import Graph

QUERIES, SQL = __spark_entry__.queries(), __spark_entry__.oracle_sql()
SF = "/root/testdata/sf0.001"


def test_join_static_knows_every_user(spark, tmp_path):
    """Users beyond 9,999, a negative one and none at all keep the group that the SQL gives."""
    at = datetime.datetime(2024, 1, 1)
    users = [0, 9_999, 10_000, 90_003, 90_003, -8, None]
    rows = [(i, at, u, "view", 1.0, "{}") for i, u in enumerate(users)]
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string, value double, props string").write.parquet(f"{tmp_path}/events.parquet")
    got = {r.event_id: r.grp for r in QUERIES["st_join_static"](spark, str(tmp_path)).collect()}
    assert got == {0: 0, 1: 3, 2: 4, 3: 4, 4: 4, 5: -1, 6: None}


def oracle(name, folder):
    """Sorted rows that the query's SQL gives on the tables of a folder."""
    import duckdb

    c = duckdb.connect()
    for f in os.listdir(folder):
        c.sql(f"create view {f.removesuffix('.parquet')} as select * from '{folder}/{f}{'/*.parquet' if os.path.isdir(f'{folder}/{f}') else ''}'")
    return sorted(c.execute(SQL[name]).fetchall())


def trade_tables(spark, at, orders):
    """Two suppliers for every order, and the orders of one customer."""
    for name, rows, schema in (
        ("lineitem", [(o, s, 1.0) for o in orders for s in (1, 2)], "l_orderkey long, l_suppkey long, l_quantity double"),
        ("orders", [(o, 1) for o in orders], "o_orderkey long, o_custkey long"),
        ("customer", [(1, 1)], "c_custkey long, c_nationkey long"),
        ("supplier", [(1, 1), (2, 1)], "s_suppkey long, s_nationkey long"),
    ):
        spark.createDataFrame(rows, schema).write.parquet(f"{at}/{name}.parquet")
    return str(at)


def test_payoff_is_that_of_a_given_graph(spark, tmp_path):
    got = sorted(map(tuple, QUERIES["eq1_payoff"](spark, SF).collect()))
    assert got == oracle("eq1_payoff", SF) and len(got) == 11
    # nothing is an origin or a terminal, so the reduced graph is the full one and no reduction pays
    whole = trade_tables(spark, tmp_path, (1, 2))
    assert not any(r.pays for r in QUERIES["eq1_payoff"](spark, whole).collect())


def test_bound_is_held_against_a_given_graph(spark, tmp_path):
    got = sorted(map(tuple, QUERIES["eq3_bound"](spark, SF).collect()))
    assert got == oracle("eq3_bound", SF) and (0.25, 0.75) in {r[:2] for r in got}
    whole = trade_tables(spark, tmp_path, (1, 2))
    assert not any(r.met for r in QUERIES["eq3_bound"](spark, whole).collect())


def test_guarantees_stand_beside_candidates(spark):
    got = sorted(map(tuple, QUERIES["guarantee_table"](spark, SF).collect()))
    assert got == oracle("guarantee_table", SF)
    found = {r[0]: r[3] for r in got}
    assert len(got) == 36 and found[3] > 0 and found[5] > 0


def test_recoverability_looks_at_the_rules_that_apply(spark, tmp_path):
    """Without relays or hubs nothing that could go wrong is applied."""
    assert sorted(map(tuple, QUERIES["recoverability"](spark, SF).collect())) == oracle("recoverability", SF)
    calm = trade_tables(spark, tmp_path, (1, 2))
    got = sorted(map(tuple, QUERIES["recoverability"](spark, calm).collect()))
    assert got == oracle("recoverability", calm) and {r[3] for r in got if r[0] != "communities"} == {"exact"}


def test_scale_free_edges_are_drawn_from_orders(spark):
    got = sorted(map(tuple, QUERIES["scale_free_edges"](spark, SF).collect()))
    assert got == oracle("scale_free_edges", SF) and len(got) == spark.read.parquet(f"{SF}/orders.parquet").count()


def test_parsed_lines_are_those_of_customers(spark):
    got = sorted(map(tuple, QUERIES["udtf_parse_edges"](spark, SF).collect()))
    assert got == oracle("udtf_parse_edges", SF) and len(got) > 50 and {r[2] for r in got} > {1.0}


def test_ranks_by_residuals_from_the_mean(spark):
    """A start at 1 gives the same ranks in a fraction of the steps that a start at 0 takes."""
    e = [(i, j, 1.0) for i in range(12) for j in range(12) if i != j and (i, j) != (0, 1)] + [(101, 7, 1.0)]
    g = Graph.of(spark.createDataFrame(e, "src long, dst long, w double")).persist()
    near = {r.id: r.val for r in programs.pagerank_delta(g, tol=1e-9, max_steps=40, start=1.0).collect()}
    rank = dict.fromkeys(near, 1.0)
    for _ in range(200):
        got = dict.fromkeys(rank, 0.0)
        for a, b, _ in e:
            got[b] += rank[a] / sum(a == x for x, _, _ in e)
        rank = {v: 0.15 + 0.85 * x for v, x in got.items()}
    assert len(near) == 13 and all(abs(near[v] - rank[v]) < 1e-6 for v in rank)


def test_parted_pairs_are_counted_not_laid_out(spark, monkeypatch):
    """900 vertices on a circle are 809,100 pairs; without one edge half of them are lost. Blocks of sources change nothing."""
    e = [(i, (i + 1) % 900, 1.0) for i in range(900)] + [(1000, 0, 1.0)]
    g = Graph.of(spark.createDataFrame(e, "src long, dst long, w double")).persist()
    for block in (4096, 200):
        monkeypatch.setattr(guarantees, "SOURCES", block)
        assert tuple(guarantees.parted(g, g.edges).first()) == (900 * 899 + 900, 0)
        # from the start of the line all 899 others are reached still, from its end none
        assert tuple(guarantees.parted(g, g.edges.where("src <> 899")).first()) == (900 * 899 + 900, 900 * 899 // 2)
    monkeypatch.setattr(guarantees, "reachable_pairs", None)  # what laid them out
    got = [tuple(r) for r in QUERIES["paths_preserved_shortcuts"](spark, SF).collect()]
    assert got == oracle("paths_preserved_shortcuts", SF) and got[0][0] > 1000


def test_community_budgets_run_side_by_side(spark, monkeypatch):
    """The three budgets meet before any of them begins, which one after another they never would."""
    meet, real = threading.Barrier(3, timeout=60), core.two_phase

    def met(g, p, budget, **options):
        meet.wait()
        return real(g, programs.communities(max_iter=1), budget, **{**options, "rules": (6,)})

    monkeypatch.setattr(core, "two_phase", met)
    monkeypatch.setattr(core.measures, "comembership_error", lambda *_: 0.0)
    got = sorted(r.requested for r in QUERIES["cd_two_phase_error"](spark, SF).collect())
    assert got == [30.0, 50.0, 75.0]
