import random

import pytest
from pyspark.sql import functions as F

from rr.functions import udf
from rr.functions import weights as W
from rr.operators import arbitration, guarantees, programs, rules, superstep
from rr.operators.budget import Budget
from rr.operators.reduce import coarsen_matching, reduce_graph
from rr.operators.superstep import Prepared, Stop, run_program
from rr.operators.two_phase import two_phase
from rr.plans import graph as G
from rr.plans.graph import Graph
from rr.sources import builders, tables
from tests.test_graph_engine import dijkstra, pairs, random_edges, vals


@pytest.fixture(scope="module")
def make(spark):
    def f(e, **options):
        return Graph.of(spark.createDataFrame(e, "src long, dst long, w double"), **options).persist()

    return f


def test_runs_never_end_silently(make, monkeypatch):
    g = make([(i, i + 1, 1.0) for i in range(1, 9)])
    p = programs.sssp(1)
    assert run_program(g, p).converged and not run_program(g, p, max_iter=3).converged
    monkeypatch.setattr(superstep, "MAX_STEPS", 4)
    with pytest.raises(RuntimeError, match="settled"):
        run_program(g, p)
    with pytest.raises(RuntimeError, match="settled"):
        programs.pagerank_delta(make([(1, 2, 1.0), (2, 1, 1.0)]), max_steps=2)


def test_state_in_parts_is_the_whole_state(make, monkeypatch):
    """Few or many deltas, merged early or late, ids as predicates or not: the values are the same."""
    e = random_edges(60, 200, 5) + [(i, i + 1, 1.0) for i in range(100, 118)] + [(0, 100, 3.0)]
    g = make(e)
    want = dijkstra(e, 0)
    for deltas, share, sweep, few in ((2, 1.0, 0.0, 0), (8, 0.01, 1.0, 50), (3, 1.0, 1.0, 0)):
        monkeypatch.setattr(superstep, "DELTAS", deltas)
        monkeypatch.setattr(superstep, "MERGE_SHARE", share)
        monkeypatch.setattr(superstep, "SWEEP_SHARE", sweep)
        monkeypatch.setattr(superstep, "FEW", few)
        monkeypatch.setattr(superstep, "MANY_ARCS", 0)
        r = run_program(g, programs.sssp(0))
        assert vals(r.values) == want and r.rows_scanned >= r.edges_read > 0
        if few:
            assert r.rows_scanned < len(r.trace) * len(e)


def test_equal_ranks_never_interfere(make, monkeypatch):
    """Ranks that tie still give a choice in which no two winners touch one edge."""
    monkeypatch.setattr(rules, "rank", lambda rule, v, seed=42, order="rule": F.lit(7).cast("long"))
    g = make([(i, i + 1, 1.0) for i in range(1, 30)] + [(30, 1, 1.0)])
    own = rules.owners(g, rules.first_match(g, (3,), 1000))
    won = {r.v for r in arbitration.choose(g.edges, own).collect()}
    assert won and not any(v % 30 + 1 in won for v in won)


def test_choice_by_vertices_is_the_choice_by_claims(make):
    e = random_edges(50, 80, 9)
    g = make(e)
    matched = rules.first_match(g, (1, 2, 3, 4), 4)
    p = None
    for r in (1, 2, 3, 4):
        q = rules.STAGE1[r](g, matched)
        p = q if p is None else p.union(q)
    for rounds in (1, None):
        by_claims = {(x.rule, x.v) for x in p.edits.join(arbitration.arbitrate(p, rounds=rounds), "prio", "left_semi").collect()}
        assert {(x.rule, x.v) for x in arbitration.choose(g.edges, rules.owners(g, matched), rounds).collect()} == by_claims


def test_undirected_rules(make):
    """A pendant, a vertex of two edges and a hub's neighbours, whichever way edges are stored; values as in the full graph."""
    e = [(2, 1, 1.0), (2, 3, 2.0), (4, 3, 1.0), (4, 5, 1.0), (5, 6, 1.0), (6, 4, 1.0)]
    g = make(e, directed=False)
    assert pairs(reduce_graph(g, rules=(1,)).edges) == {(2, 3): 2, (3, 4): 1, (4, 5): 1, (5, 6): 1, (4, 6): 1}
    r = reduce_graph(g, rules=(3,), policy=W.add)
    assert r.stats["m_reduced"] < len(e) and guarantees.weights_broken(r, W.add) == 0
    big = random_edges(40, 70, 3)
    for seed_edges, sets in ((big, ((1,), (3,), (4,))), ([(b, a, w) for a, b, w in big], ((1, 3, 4, 5, 6),))):
        u = make(seed_edges, directed=False)
        base = vals(run_program(u, programs.cc()).values)
        for chosen in sets:
            assert vals(two_phase(u, programs.cc(), Budget.erp(50), rules=chosen, hub_threshold=5).values) == base


def test_matching_and_phases(make):
    e = random_edges(40, 90, 8)
    g = make(e)
    r = coarsen_matching(g)
    gone = {x.id for x in r.removed.collect()}
    assert gone and not gone & {x.id for x in r.vertices.collect()}
    cc = vals(run_program(g, programs.cc()).values)
    assert vals(two_phase(g, programs.cc(), Budget(), reduced=r).values) == cc
    p = programs.sssp(0)
    full = Prepared(g, p)
    for options in ({"unified": True}, {"prepared": full}, {"phase1_stop": Stop.updated_below(0.5)}, {"chain": "whole"}, {"per_vertex": "sample", "rounds": 1}):
        assert vals(two_phase(g, p, Budget.erp(60), hub_threshold=6, **options).values) == dijkstra(e, 0)
    back = programs.sssp(0, "in", bound=programs.length_bound(g))
    assert vals(two_phase(g, back, Budget.all(), hub_threshold=6, map_rule="carry").values) == dijkstra(e, 0)
    with pytest.raises(ValueError):
        two_phase(g, p, Budget.all(), hub_threshold=6, map_rule="carry")


def test_communities_against_dictionaries(make):
    """Rounds of the most frequent label, ties to the own one or else the least."""
    e = random_edges(30, 60, 13)
    nb = {}
    for a, b, _ in e:
        nb.setdefault(a, set()).add(b)
        nb.setdefault(b, set()).add(a)
    label = {v: v for v in nb}
    for _ in range(4):
        new = {}
        for v, own in nb.items():
            count = {}
            for x in own:
                count[label[x]] = count.get(label[x], 0) + 1
            new[v] = min(count, key=lambda c: (-count[c], c != label[v], c))
        label = new
    assert vals(run_program(make(e), programs.communities(max_iter=4)).values) == label


def test_near_vectors_in_blocks(spark, tmp_path, monkeypatch):
    r = random.Random(2)
    rows = [(i, [round(r.random(), 3) for _ in range(6)]) for i in range(70)] + [(100, None), (None, [0.1] * 6)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    whole = {i: [int(float(x) * 1000 // 1) for x in map(lambda y: __import__("numpy").float64(__import__("numpy").float32(y)), v)] for i, v in rows if i is not None and v is not None}
    want = set()
    for a, x in whole.items():
        near = sorted((sum((p - q) ** 2 for p, q in zip(x, y)), b) for b, y in whole.items() if b != a)[:8]
        want |= {(a, b, float(d)) for d, b in near}
    for size in (4096, 16):
        monkeypatch.setattr(builders, "BLOCK_VECTORS", size)
        assert {tuple(x) for x in builders.near_vectors(spark, str(tmp_path)).collect()} == want


def test_leaks_are_found_anywhere(spark, tmp_path):
    words = [f"w{i}" for i in range(40)]
    spark.createDataFrame([(1, " ".join(words)), (2, None), (3, "Only Three words")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = [(1, "x y " + " ".join(words[25:38]) + " z"), (2, " ".join(words[:7])), (3, "only three, WORDS"), (4, None), (5, "only three words more")]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert {(r.src // 16, r.dst // 16, r.w) for r in builders.leak(spark, str(tmp_path)).collect()} == {(1, 1, 6.0), (3, 3, 1.0)}


def test_edge_lists_and_bucketed_tables(spark, tmp_path):
    path = tmp_path / "e.txt"
    path.write_text("# a\n% b\n\n1\t2\t0.5\n 2 3 1\n")
    assert pairs(tables.edge_list(spark, str(path), weighted=True)) == {(1, 2): 0.5, (2, 3): 1.0}
    path.write_text("1 2\nx y\n")
    assert pairs(tables.edge_list(spark, str(path), strict=False)) == {(1, 2): 1.0}
    with pytest.raises(Exception, match="not an edge"):
        tables.edge_list(spark, str(path)).collect()
    g = Graph.of(spark.createDataFrame([(1, 2, 1.0), (2, 3, 1.0)], "src long, dst long, w double"))
    tables.save_graph(g, "rr_saved", 3)
    try:
        back = tables.load_graph(spark, "rr_saved")
        assert pairs(back.edges) == pairs(g.edges) and back.vertices.count() == 3
        assert "Exchange" not in back.edges.groupBy("dst").count()._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.sql("drop table rr_saved_edges")
        spark.sql("drop table rr_saved_vertices")


def test_rules_written_over_batches(spark, make):
    g = make([(1, 2, 1.0), (2, 3, 5.0), (3, 1, 2.0)])
    out = udf.propose_with(g.edges, lambda b: b[b["w"] > 1][["src", "dst"]], "src long, dst long")
    assert {tuple(r) for r in out.collect()} == {(2, 3), (3, 1)}
    assert G.pick_source(g) == 1
