"""Findings of the fifth round: studies without caps, and reductions of few arcs in one task."""

import random

import pytest

from rr.functions import weights as W
from rr.operators import measures, reduce
from rr.operators.budget import Budget
from rr.operators.reduce import reduce_graph
from rr.plans import experiments as X
from rr.plans import graph as G
from rr.plans import methods  # noqa: F401  it registers its queries
from rr.plans.queries import QUERIES
from tests.conftest import SF


def test_efficiency_reduces_without_a_cap(spark):
    """Its reductions look for shortcuts at every edge, and choose to the end."""
    g = X.load(spark, SF, "scale_free")
    whole, cut = (measures.erp(reduce_graph(g, Budget.erp(50), hub_threshold="auto", **o)) for o in ({}, {"per_vertex": "sample", "rounds": 2}))
    (row,) = X.efficiency(spark, SF, ("scale_free",), ("cc",), (50,))
    assert row["actual"] == round(whole, 4) < round(cut, 4) and row["error"] == 0


def _tables(r):
    rows = lambda df, *c: sorted(map(str, df.select(*c).collect()))
    made = None if r.made is None else rows(r.made, "prio", "rule", "v", "via", "src", "dst", "w", "w1", "w2")
    stats = {k: v for k, v in r.stats.items() if k != "seconds"}
    return rows(r.vertices, "id"), rows(r.edges, "src", "dst", "w", "is_new"), rows(r.removed, "id", "rule", "rep"), rows(r.edits, "prio", "rule", "v", "saved"), rows(r.changed, "src", "dst"), made, stats


CASES = {
    "all_rules": (Budget.erp(40), {"policy": W.path_safe, "hub_threshold": 6}),
    "sampled": (Budget.erp(50), {"per_vertex": "sample", "rounds": 2, "hub_threshold": "auto", "protect": [0]}),
    "hubs": (Budget.all(), {"rules": (4,), "hub_threshold": 4, "policy": W.width_safe}),
    "count": (Budget.edits(30), {"rules": (4, 5, 6), "hub_threshold": 2, "order": "vertex", "thin": "quota", "drop_isolated": True}),
}


@pytest.mark.parametrize("name", CASES)
def test_reduction_takes_one_task(spark, monkeypatch, name):
    """All tables of a reduction are those that jobs make, with nothing written but the one table."""
    draw = random.Random(3)
    e = {(int(60 * draw.random() ** 2), int(60 * draw.random() ** 3)) for _ in range(200)} | {(200 + i, 201 + i) for i in range(6)} | {(0, 200)}
    g = G.Graph.of(spark.createDataFrame([(a, b, float(draw.randint(1, 9))) for a, b in sorted(e)], "src long, dst long, w double"), spark.createDataFrame([(777,)], "id long")).persist()
    written, real, (budget, options) = [], reduce.cut, CASES[name]
    monkeypatch.setattr(reduce, "cut", lambda df, n: written.append(n) or real(df, n))
    one = _tables(reduce_graph(g, budget, **options))
    assert written == ["reduction"] and one[3]
    monkeypatch.setattr(reduce, "_in_one_task", lambda *a, **o: None)
    assert _tables(reduce_graph(g, budget, **options)) == one


def test_reduction_of_many_paths_takes_jobs(spark, monkeypatch):
    """Where one task would look at too many two-edge paths, and of a graph without anything, jobs are taken."""
    g = G.Graph.of(spark.createDataFrame([(a, b, 1.0) for a in range(5) for b in range(5) if a != b], "src long, dst long, w double")).persist()
    few = _tables(reduce_graph(g, Budget.erp(80), rules=(5,)))
    monkeypatch.setattr(G, "DETOUR_WEDGES", 1)
    assert _tables(reduce_graph(g, Budget.erp(80), rules=(5,))) == few and few[3]
    none = G.Graph.of(spark.createDataFrame([], "src long, dst long, w double"))
    assert reduce_graph(none).stats["n"] == 0


def test_bounds_reduce_in_one_task(spark, monkeypatch):
    """No reduction of ``bounds_on_survivors`` takes jobs where arcs are few."""
    tasks, jobs, one = [], [], reduce._in_one_task
    monkeypatch.setattr(reduce, "_in_one_task", lambda *a, **o: tasks.append(1) or one(*a, **o))
    monkeypatch.setattr(reduce, "_by_jobs", lambda *a: jobs.append(1))
    assert [tuple(r) for r in QUERIES["bounds_on_survivors"](spark, SF).collect()] == [(True, True)] and tasks and not jobs
