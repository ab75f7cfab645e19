"""Findings of the fourth round: few arcs take one task, not jobs for every step or round."""

import random

import pytest

from rr.operators import arbitration, local, programs, superstep
from rr.operators.rules import Proposals
from rr.operators.superstep import Stop, run_program
from rr.plans import graph as G


def _graph(spark, n=24, m=60):
    draw = random.Random(7)
    e = {(draw.randrange(n), draw.randrange(n)) for _ in range(m)} | {(90, 91), (91, 90)}
    return G.Graph.of(spark.createDataFrame([(a, b, float(draw.randint(1, 9))) for a, b in sorted(e)], "src long, dst long, w double")).persist()


CASES = {
    "pagerank": lambda g: run_program(g, programs.pagerank(tol=1e-2)),
    "pagerank_k": lambda g: run_program(g, programs.pagerank(normalize=False, max_iter=2)),
    "sssp_self": lambda g: run_program(g, programs.sssp(0)),
    "sssp_cut": lambda g: run_program(g, programs.sssp(0), stop=Stop.iters(2)),
    "sssp_in": lambda g: run_program(g, programs.sssp(0, "in", bound=20.0)),
    "sswp_self": lambda g: run_program(g, programs.sswp(0)),
    "cc": lambda g: run_program(g, programs.cc()),
    "coloring": lambda g: run_program(g, programs.coloring(programs.colour_ranks(g).persist())),
    "communities": lambda g: run_program(g, programs.communities(max_iter=6)),
}


@pytest.mark.parametrize("name", CASES)
def test_programs_take_one_task(spark, monkeypatch, name):
    """The same values, steps, messages and pending vertices as with a job a step, and no job a step for few arcs."""
    started, state, g = [], superstep._State, _graph(spark)
    monkeypatch.setattr(superstep, "_State", lambda *a: started.append(1) or state(*a))
    seen = []
    for most in (superstep.LOCAL_ARCS, 0):
        monkeypatch.setattr(superstep, "LOCAL_ARCS", most)
        started.clear()
        r = CASES[name](g)
        assert bool(started) == (most == 0)
        trace = [{k: round(float(v), 9) for k, v in t.items() if k != "ms"} for t in r.trace]
        seen.append((sorted((x.id, round(x.val, 9)) for x in r.values.collect()), trace, r.converged, None if r.pending is None else sorted(x.id for x in r.pending.collect())))
    assert seen[0] == seen[1]


def test_small_graph_of_labels_ends_in_a_cycle(spark):
    """Two vertices that swap labels for ever are left after two steps that repeat."""
    g = G.Graph.of(spark.createDataFrame([(1, 2), (2, 1)], "src long, dst long")).persist()
    r = run_program(g, programs.communities(max_iter=20))
    assert len(r.trace) == 3 and not r.converged and sorted(map(tuple, r.values.collect())) == [(1, 2), (2, 1)]


def test_choice_takes_one_task(spark, monkeypatch):
    """Applications of all modes, and claims, are chosen as in rounds of jobs, cut short or not."""
    draw = random.Random(11)
    edges = spark.createDataFrame(sorted({(draw.randrange(30), draw.randrange(30)) for _ in range(60)}), "src long, dst long")
    apps = {v: (draw.choice((1, 3, 4)), draw.randrange(8)) for v in range(100, 118)}
    rows = sorted({(x, v, r, rank, "D" if r == 1 else "X") for v, (r, rank) in apps.items() for x in draw.sample(range(30), 2 if r == 4 else 1)})
    own = spark.createDataFrame(rows, "x long, v long, rule int, rank long, mode string").persist()
    claims = [(f"{draw.randrange(30):02d}", draw.randrange(6), draw.randrange(6), draw.choice("DXS")) for _ in range(60)]
    p = Proposals(spark.createDataFrame([(f"{i:02d}", 5, i) for i in range(31)], "prio string, rule int, v long"), spark.createDataFrame(claims, "prio string, src long, dst long, mode string"))
    for rounds in (None, 1):
        slow = sorted(map(tuple, arbitration.choose(edges, own, rounds).collect()))
        assert slow and sorted(map(tuple, arbitration.choose(edges, own, rounds, m=60).collect())) == slow
        won = []
        for most in (superstep.LOCAL_ARCS, 0):
            with monkeypatch.context() as m:
                m.setattr(superstep, "LOCAL_ARCS", most)
                calls, real = [], local.arbitrate
                m.setattr(local, "arbitrate", lambda *a: calls.append(1) or real(*a))
                won.append(sorted(r.prio for r in arbitration.arbitrate(p, rounds=rounds).collect()))
                assert bool(calls) == (most > 0)
        assert won[0] == won[1] and won[0]


def test_detours_take_one_stage(spark, monkeypatch):
    """Every triangle of a graph with a hub, looked up in arrays or joined."""
    draw = random.Random(5)
    e = {(draw.randrange(30), draw.randrange(30)) for _ in range(200)} | {(40, i) for i in range(30)}
    e = {x for x in e if x[0] != x[1]}
    want = sorted((v, u, w) for v, u in e for x, w in e if x == u and v != w and (v, w) in e)
    df = spark.createDataFrame(sorted(e), "src long, dst long")
    calls, few = [], G._detours_of_few
    monkeypatch.setattr(G, "_detours_of_few", lambda x: calls.append(1) or few(x))
    assert sorted(map(tuple, G.detours(df).collect())) == want and calls
    calls.clear()
    monkeypatch.setattr(G, "DETOUR_WEDGES", 0)
    assert sorted(map(tuple, G.detours(df).collect())) == want and not calls


def test_observed_effects_of_few_edges(spark, monkeypatch):
    """Effects of a made-up reduction, components of either graph taking one task, not rounds."""
    from rr.operators import components, guarantees
    from rr.operators.reduce import ReducedGraph

    edges = lambda e: spark.createDataFrame([(a, b, 1.0) for a, b in e], "src long, dst long, w double")
    ids = lambda v: spark.createDataFrame([(x,) for x in v], "id long")
    g = G.Graph.of(edges([(1, 2), (2, 3), (4, 5)]), ids([9])).persist()
    digests, real = [], components._digest
    monkeypatch.setattr(components, "_digest", lambda e: digests.append(1) or real(e))
    for v, e, want in (((1, 2, 4, 5, 9), [(1, 2), (4, 5), (1, 4)], [False, True, True, True, True, False]), ((1, 2, 3, 4, 5, 9), [(1, 2), (4, 5)], [False, False, False, True, False, True]), ((1, 2, 3, 4, 5, 9), [(1, 2), (2, 3), (4, 5)], [False] * 6)):
        digests.clear()
        seen = {r.property: r.occurred for r in guarantees.observe(g, ReducedGraph(ids(v), edges(e), None, None)).collect()}
        assert [seen[p] for p in guarantees.PROPERTIES] == want and len(digests) == 2
    draw = random.Random(2)
    links = edges([(draw.randrange(60), draw.randrange(60)) for _ in range(40)])
    assert sorted(map(tuple, components.star_components(links, "src", "dst", few=40).collect())) == sorted(map(tuple, components.star_components(links, "src", "dst").collect()))


def test_bounds_of_both_programs_run_side_by_side(spark, monkeypatch):
    import threading

    from rr.plans import methods, queries

    both = threading.Barrier(2)
    monkeypatch.setattr(methods, "_bounds", lambda g, p, low: both.wait(30) >= 0)
    assert queries.QUERIES["bounds_on_survivors"](spark, "/root/testdata/sf0.001").first() == (True, True)


class _Met(Exception):
    pass


STUDIES = {
    "reduction_table": {"graphs": ("g",), "erps": (75, 50)},
    "memory_growth": {"graphs": ("g",), "erps": (75, 50)},
    "community_error": {"graphs": ("g",), "erps": (75, 50)},
    "prefix_ablation": {"graphs": ("g",)},
    "early_termination": {"names": ("sssp_self", "cc")},
    "baselines": {"erps": (50,)},
    "efficiency": {"graphs": ("g",), "names": ("sssp_self", "cc"), "erps": (75,), "programs_at_once": 2},
}


@pytest.mark.parametrize("name", STUDIES)
def test_cases_of_a_study_run_side_by_side(spark, monkeypatch, name):
    """Two cases of a study meet before either ends."""
    import threading

    from rr.plans import experiments as X

    both, g = threading.Barrier(2), _graph(spark)

    def meet(*a, **k):
        both.wait(20)
        raise _Met

    monkeypatch.setattr(X, "load", lambda *a: g)
    for f in ("reduce_graph", "two_phase"):
        monkeypatch.setattr(X, f, meet)
    for f in ("reduce_random", "coarsen_matching"):  # the third case of the baselines has nobody to meet
        monkeypatch.setattr(X, f, meet if f == "reduce_random" else lambda *a: 1 / 0)
    with pytest.raises(_Met):
        getattr(X, name)(spark, "", threads=2, **STUDIES[name])
