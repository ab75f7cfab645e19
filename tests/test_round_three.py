"""Findings of the third round."""

from rr.plans import lineage


def test_driver_gives_memory_back(spark, monkeypatch):
    """The JVM of the driver trims its allocator, as tables are written, but not at every one of them."""
    assert lineage.trim(spark) is True
    calls, real = [], lineage.trim
    monkeypatch.setattr(lineage, "trim", lambda s: calls.append(real(s)))
    monkeypatch.setattr(lineage, "_trimmed", [float("-inf")])
    monkeypatch.setattr(lineage, "TRIM_S", 3600)
    assert [lineage.cut(spark.range(3), "t").count() for _ in range(3)] == [3, 3, 3] and calls == [True]
    monkeypatch.setattr(lineage, "TRIM_S", -1)
    lineage.cut(spark.range(3), "t")
    assert calls == [True, True]


def test_steps_in_one_task_are_those_of_the_jobs(spark, monkeypatch):
    """Values, steps, messages and what is pending are the same whether steps are jobs or passes inside one task."""
    import random

    from rr.operators import programs, superstep
    from rr.operators.superstep import run_program
    from rr.plans.graph import Graph

    draw = random.Random(3)
    e = {(draw.randrange(30), draw.randrange(30)) for _ in range(70)} | {(90, 91), (91, 90)}
    g = Graph.of(spark.createDataFrame([(a, b, float(draw.randint(1, 9))) for a, b in sorted(e)], "src long, dst long, w double")).persist()
    source = min(a for a, b in e if a != b)
    runs = [lambda: run_program(g, programs.sswp(source, "in")), lambda: run_program(g, programs.sswp(source, "in"), max_iter=2)]
    started = []
    state = superstep._State
    monkeypatch.setattr(superstep, "_State", lambda *a: started.append(1) or state(*a))
    for run in runs:
        seen = []
        for most in (superstep.LOCAL_ARCS, 0):
            with monkeypatch.context() as m:
                m.setattr(superstep, "LOCAL_ARCS", most)
                started.clear()
                r = run()
                assert bool(started) == (most == 0)  # no job a step for few arcs
                trace = [{k: round(v, 9) for k, v in t.items() if k != "ms"} for t in r.trace]
                seen.append((sorted((x.id, round(x.val, 9)) for x in r.values.collect()), trace, r.converged, None if r.pending is None else sorted(x.id for x in r.pending.collect())))
        assert seen[0] == seen[1]
