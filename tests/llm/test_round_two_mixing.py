from rr.llm import mixing


def test_one_schedule_for_any_number_of_sources(spark, monkeypatch):
    """The same rows take the same slots, each within one block of its weight, however few sources a bound names."""
    weights = {f"s{i}": 1.0 + i % 5 for i in range(40)}
    rows = [(i * 100 + j, s, "x" * 10) for i, s in enumerate(weights) for j in range(int(weights[s]) * 10)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    want = {tuple(r) for r in mixing.mix(docs, weights, block_chars=10).collect()}
    monkeypatch.setattr(mixing, "MAX_SOURCES", 10)
    monkeypatch.setattr(mixing, "GROUP_SOURCES", 8)
    got = mixing.mix(docs, weights, block_chars=10).collect()
    assert {tuple(r) for r in got} == want and len(got) == len(rows)
    total = sum(weights.values())
    for s, w in weights.items():
        at = sorted(r.slot for r in got if r.source == s)
        assert all(abs(j + 1 - w / total * (t + 1)) < 1 for j, t in enumerate(at))
