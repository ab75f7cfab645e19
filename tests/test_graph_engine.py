import hashlib
import heapq
import random

import pytest
from pyspark.sql import functions as F

from rr.functions import weights as W
from rr.operators import guarantees, measures, programs, rules
from rr.operators.arbitration import arbitrate
from rr.operators.budget import Budget
from rr.operators.reduce import reduce_graph
from rr.operators.superstep import Stop, certify, run_program
from rr.operators.two_phase import seeds, two_phase
from rr.plans.graph import Graph, detours

INF = float("inf")


def edges(text):
    out = []
    for t in text.split():
        a, rest = t.split(">")
        b, _, w = rest.partition(":")
        out.append((int(a), int(b), float(w or 1)))
    return out


@pytest.fixture(scope="module")
def make(spark):
    def f(e, **options):
        e = edges(e) if isinstance(e, str) else e
        return Graph.of(spark.createDataFrame(e, "src long, dst long, w double"), **options).persist()

    return f


def vals(df):
    return {r.id: r.val for r in df.collect()}


def pairs(df):
    return {(r.src, r.dst): r.w for r in df.collect()}


def dijkstra(e, s):
    out, dist, heap = {}, {}, [(0.0, s)]
    for a, b, w in e:
        out.setdefault(a, []).append((b, w))
    while heap:
        d, v = heapq.heappop(heap)
        if v in dist:
            continue
        dist[v] = d
        for b, w in out.get(v, []):
            if b not in dist:
                heapq.heappush(heap, (d + w, b))
    return {v: dist.get(v, INF) for a, b, _ in e for v in (a, b)}


def widest(e, s):
    width = {v: 0.0 for a, b, _ in e for v in (a, b)} | {s: INF}
    for _ in width:
        for a, b, w in e:
            if b != s:
                width[b] = max(width[b], min(width[a], w))
    return width


def random_edges(n, m, seed):
    r = random.Random(seed)
    best = {}
    for _ in range(m):
        a, b = r.randrange(n), min(r.randrange(n), r.randrange(n))
        if a != b:
            best[a, b] = float(r.randint(1, 20))
    return [(a, b, w) for (a, b), w in best.items()]


FEEDERS = "10>4:1 4>1:2 5>2:3 1>9:1 2>9:1 3>9:1 1>2:7 3>6:4 9>7:1 6>4:1 7>5:1"


def test_chain(make):
    g = make("1>2:1 2>3:2 3>4:3 4>5:4")
    r = reduce_graph(g, rules=(1, 2, 3), protect=[1], policy=W.path_safe)
    assert pairs(r.edges) == {(1, 2): 1, (2, 4): 5} and r.stats["actual_erp"] == 50
    tp = two_phase(g, programs.sssp(1), Budget.all(), rules=(1, 2, 3))
    assert vals(tp.phase1.values) == {1: 0, 2: 1, 4: 6}
    assert {x.id for x in seeds(g, r, programs.sssp(1)).collect()} == {3, 4, 5}
    assert vals(tp.values) == {1: 0, 2: 1, 3: 3, 4: 6, 5: 10}
    cut_short = two_phase(g, programs.sssp(1), Budget.all(), rules=(2,), phase1_stop=Stop.iters(1))
    assert vals(cut_short.values) == vals(tp.values)


def test_whole_chain(make):
    got = {(r["head"], r["tail"], r["w"], r["n"]) for r in rules.relay_chains(make("1>2:1 2>3:2 3>4:3 4>5:4 9>2:1 5>7:1 5>8:1 9>1:1 20>21:1 21>20:1")).collect()}
    assert got == {(2, 5, 9.0, 2), (9, 2, 2.0, 1)}


def test_relay_meets_edges(make):
    g = make("1>2:1 2>3:1 1>3:5 3>1:1")
    assert pairs(reduce_graph(g, rules=(3,), policy=W.path_safe).edges) == {(1, 3): 2, (3, 1): 1}
    assert pairs(reduce_graph(g, rules=(3,), policy=W.width_safe).edges) == {(1, 3): 5, (3, 1): 1}
    r = reduce_graph(make("1>2:1 2>1:1 1>3:1 3>1:1"), rules=(3,))
    assert pairs(r.edges) == {} and {x.id for x in r.removed.collect()} == {2, 3}


def test_feeders(make):
    g = make(FEEDERS)
    truth = {10: 0, 4: 1, 1: 3, 9: 4, 7: 5, 5: 6, 2: 9, 3: INF, 6: INF}
    r = reduce_graph(g, rules=(4,), hub_threshold=2, protect=[10], policy=W.path_safe)
    assert pairs(r.edges) == {(10, 4): 1, (4, 9): 3, (5, 9): 4, (9, 6): INF, (9, 7): 1, (6, 4): 1, (7, 5): 1}
    bound = programs.length_bound(g)
    for form, policy, exact in (("self", W.equal, False), ("in", W.equal, True), ("self", W.path_safe, True), ("in", W.path_safe, True)):
        got = vals(two_phase(g, programs.sssp(10, form, bound=bound), Budget.all(), rules=(4,), hub_threshold=2, policy=policy).values)
        assert (got == truth) == exact


def test_detours_and_hub(make, spark):
    assert {(r.v, r.w) for r in detours(make("1>2 2>3 1>3 3>1").edges).collect()} == {(1, 3)}
    e = random_edges(30, 200, 4)
    have = {(a, b) for a, b, _ in e}
    want = {(v, u, w) for v, u in have for u2, w in have if u2 == u and v != w and (v, w) in have}
    got = [(r.v, r.u, r.w) for r in detours(make(e).edges).collect()]
    assert set(got) == want and len(got) == len(want)
    full = make("1>2 2>1 1>3 3>1 2>3 3>2")
    left = pairs(reduce_graph(full, Budget.erp(10), rules=(5,), per_vertex="all").edges)
    assert 3 <= len(left) <= 4 and all(any((v, u) in left and (u, w) in left for u in (1, 2, 3)) for v in (1, 2, 3) for w in (1, 2, 3) if v != w and (v, w) not in left)
    hub = make(" ".join(f"{i}>11:1" for i in range(1, 11)) + " 11>1:1")
    first, second = (set(pairs(reduce_graph(hub, Budget.erp(54.6), rules=(6,), hub_threshold=5, thin="quota").edges)) for _ in range(2))
    assert first == second and len(first) == 6


def test_stale_values(make, spark):
    g = make("1>2:10 2>3:1 3>2:1")
    warm = spark.createDataFrame([(1, 0.0), (2, 2.0), (3, 3.0)], "id long, val double")
    bound = programs.length_bound(g)
    assert vals(run_program(g, programs.sssp(1, "in", bound=bound), init=warm).values) == {1: 0, 2: 10, 3: 11}
    assert vals(run_program(g, programs.sssp(1), init=warm).values) == {1: 0, 2: 2, 3: 3}
    g = make("1>2:1 3>4:1 4>3:1")
    warm = spark.createDataFrame([(1, 0.0), (2, 1.0), (3, 5.0), (4, 6.0)], "id long, val double")
    assert vals(run_program(g, programs.sssp(1, "in", bound=programs.length_bound(g)), init=warm).values) == {1: 0, 2: 1, 3: INF, 4: INF}
    g = make("1>2:5 2>3:10 3>2:10")
    assert vals(run_program(g, programs.sswp(1)).values) == {1: INF, 2: 5, 3: 5}
    stuck = spark.createDataFrame([(1, INF), (2, 9.0), (3, 9.0)], "id long, val double")
    assert vals(run_program(g, programs.sswp(1), init=stuck).values)[2] == 9


def test_small_programs(make):
    assert vals(run_program(make("1>2"), programs.cc()).values) == {1: 1, 2: 1}
    g = make("1>2 1>3")
    r = reduce_graph(g, rules=(1,))
    assert {x.property for x in guarantees.observe(g, r).collect() if x.occurred} == {"V-SUB", "E-SUB", "C-SPLIT"}
    assert vals(two_phase(g, programs.cc(), Budget.all(), rules=(1,)).values) == {1: 1, 2: 1, 3: 1}
    g = make("1>2 1>3 2>1 3>1")
    ranks = vals(run_program(g, programs.pagerank(tol=1e-9)).values)
    assert ranks[1] == pytest.approx(1.459459, abs=1e-5) and ranks[2] == ranks[3] == pytest.approx(0.770270, abs=1e-5)
    g = make("1>2 2>3 3>1 4>1", directed=False)
    p = programs.coloring(programs.colour_ranks(g))
    assert vals(run_program(g, p).values) == {1: 0, 2: 1, 3: 2, 4: 1}


def greedy(g_edges, vertices, ruleset, threshold, seed=42):
    """The sequential scan in priority order over rules 1-4."""
    ind, outd, into, out = {}, {}, {}, {}
    for a, b, _ in g_edges:
        outd[a] = outd.get(a, 0) + 1
        ind[b] = ind.get(b, 0) + 1
        into.setdefault(b, set()).add(a)
        out.setdefault(a, set()).add(b)
    apps = []
    for v in vertices:
        i, o = ind.get(v, 0), outd.get(v, 0)
        rule = 1 if 1 in ruleset and i == 0 and o > 0 else 2 if 2 in ruleset and o == 0 and i > 0 else 3 if 3 in ruleset and i == o == 1 else 4 if 4 in ruleset and i > threshold else None
        if rule:
            prio = f"{rule}{hashlib.md5(f'{seed}:{v}'.encode()).hexdigest()}:{v}:{rule}"
            if rule == 1:
                claims = {(v, x): "D" for x in out[v]}
            elif rule == 2:
                claims = {(x, v): "D" for x in into[v]}
            else:
                members = [v] if rule == 3 else into[v]
                claims = {e: "X" for m in members for e in [*((x, m) for x in into.get(m, ())), *((m, x) for x in out.get(m, ()))]}
            apps.append((prio, claims))
    taken, won = {}, set()
    for prio, claims in sorted(apps):
        if all(e not in taken or (m == "D" and taken[e] == "D") for e, m in claims.items()):
            taken |= claims
            won.add(prio)
    return won


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_arbitration_is_the_greedy_scan(make, seed):
    e = random_edges(60, 90, seed)
    g = make(e)
    matched = rules.first_match(g, (1, 2, 3, 4), 4)
    p = None
    for r in (1, 2, 3, 4):
        q = rules.STAGE1[r](g, matched)
        p = q if p is None else p.union(q)
    got = {x.prio for x in arbitrate(p).collect()}
    assert got == greedy(e, {v for a, b, _ in e for v in (a, b)}, (1, 2, 3, 4), 4)


def test_budget_prefix(make):
    g = make(random_edges(60, 90, 7))
    full = [(x.prio, x.saved) for x in sorted(reduce_graph(g, rules=(1, 2, 3, 4), hub_threshold=4).edits.collect())]
    assert full
    for k in (1, 3, 5):
        got = sorted(x.prio for x in reduce_graph(g, Budget.edits(k), rules=(1, 2, 3, 4), hub_threshold=4).edits.collect())
        assert got == [p for p, _ in full[:k]]
    m = g.edges.count()
    part = sorted((x.prio, x.saved) for x in reduce_graph(g, Budget.erp(90), rules=(1, 2, 3, 4), hub_threshold=4).edits.collect())
    need, run, want = m * 0.1, 0, []
    for p, s in full:
        if run >= need:
            break
        want.append(p)
        run += s
    assert [p for p, _ in part] == want


@pytest.mark.parametrize("seed", [11])
def test_exact_programs_stay_exact(make, seed):
    e = random_edges(50, 170, seed)
    g = make(e)
    want = dijkstra(e, 0)
    wide = widest(e, 0)
    for chosen in ((1, 2, 3), (4,), (5,), (6,), (1, 2, 3, 4, 5, 6)):
        r = two_phase(g, programs.sssp(0), Budget.erp(50), rules=chosen, hub_threshold=6)
        assert vals(r.values) == want and certify(g, r.values, programs.sssp(0))
        small, full = r.phase1.values, r.values
        assert guarantees.bounds_hold(full, small)
    assert vals(two_phase(g, programs.sswp(0), Budget.erp(50), hub_threshold=6).values) == wide
    base = vals(run_program(g, programs.cc()).values)
    assert vals(two_phase(g, programs.cc(), Budget.erp(50), hub_threshold=6).values) == base == vals(programs.cc_jump(g))
    p = programs.pagerank(tol=1e-9)
    assert measures.max_abs_diff(two_phase(g, p, Budget.erp(50), hub_threshold=6).values, run_program(g, p).values) < 1e-6
    c = programs.coloring(programs.colour_ranks(g).persist())
    assert measures.max_abs_diff(two_phase(g, c, Budget.erp(50), hub_threshold=6).values, run_program(g, c).values) == 0


def test_matrix_and_invariants(make):
    e = random_edges(40, 80, 21)
    g = make(e)
    have = {(a, b) for a, b, _ in e}
    for rule in range(1, 7):
        r = reduce_graph(g, Budget.erp(60) if rule > 4 else Budget.all(), rules=(rule,), hub_threshold=4)
        seen = {x.property for x in guarantees.observe(g, r).collect() if x.occurred}
        assert all(guarantees.MATRIX[rule][guarantees.PROPERTIES.index(p)] != "no" for p in seen)
        kept = {(x.src, x.dst) for x in r.edges.where("not is_new").collect()}
        assert kept <= have
        gone = {x.id for x in r.removed.collect()}
        assert not gone & {x.id for x in r.vertices.collect()}
        assert not {v for x in pairs(r.edges) for v in x} & gone
    assert guarantees.composed((1, 5)) == {"V-ADD": "no", "V-SUB": "yes", "E-ADD": "no", "E-SUB": "yes", "C-MERGE": "no", "C-SPLIT": "maybe"}


def test_degenerate(spark):
    from rr.plans.experiments import degenerate

    assert all(r["error"] == 0 for r in degenerate(spark))
    assert Graph.of(spark.createDataFrame([(1, None, 1.0), (2, 2, 1.0)], "src long, dst long, w double")).edges.count() == 0


def test_measures():
    assert measures.size_bound(0.25) == 0.75
    assert measures.pays_off({"I": 10, "P_G": 1.0, "I1": 10, "P_T": 0.4, "I2": 3, "P_G_T": 0.8})


def test_sources_and_sinks(spark, tmp_path):
    from rr.sources import tables

    path = tmp_path / "e.txt"
    path.write_text("% a comment\n1\t2\n2\t3\n3\t3\n")
    assert pairs(tables.edge_list(spark, str(path))) == {(1, 2): 1.0, (2, 3): 1.0}
    e = tables.edge_list(spark, str(path))
    for f in ("parquet", "csv", "json", "orc"):
        tables.save_values(e, str(tmp_path / f), f)
        assert pairs(tables.edges(spark, str(tmp_path / f), f)) == pairs(e)
    assert tables.scale_free(spark, 5).count() == 16 * 32


def test_skips_without_llm():
    """The graph engine imports nothing of the operators' subpackage."""
    import pathlib

    root = pathlib.Path(__file__).resolve().parent.parent / "rr"
    for f in root.rglob("*.py"):
        if "llm" not in f.parts:
            assert "rr.llm" not in f.read_text()
    assert F is not None
