import random
from collections import defaultdict
from fractions import Fraction

from rr.llm import mixing


def test_schedule_stays_within_one_block():
    """Against the given weights, over many blocks, for weights of no common measure."""
    many = {f"s{i}": 1 + (i * 37 % 11) / 7 for i in range(300)} | {"big": 210.3}
    for weights, rounds in (({"a": 1000.0, "b": 1.0, "c": 1000 / 3}, 100_000), ({"a": 1.0}, 100), (many, 40_000), ({"a": 5.0, "b": 3.0, "c": 1.0, "d": 0.01}, 50_000)):
        shares, total = mixing.exact_shares(weights)
        whole = sum(map(Fraction, weights.values()))
        assert all(Fraction(shares[s], total) == Fraction(w) / whole for s, w in weights.items())
        plan = mixing.schedule(shares, total, {s: shares[s] * rounds // total + 1 for s in weights})
        for s, at in plan.items():
            # before and after each of its blocks, a source is less than one block from its share of the slots
            assert all(abs(j * total - shares[s] * t) < total and abs((j + 1) * total - shares[s] * (t + 1)) < total for j, t in enumerate(at))
        every = sorted(t for at in plan.values() for t in at)
        assert len(every) == len(set(every)) and every[: rounds // 2] == list(range(rounds // 2))


def test_mix(docs, messy, nothing):
    for df in (docs, messy):
        out = mixing.mix(df, block_chars=3000).collect()
        assert len(out) == df.count()
        assert all(r.release <= r.slot < r.deadline for r in out)
        owners = defaultdict(set)
        for r in out:
            owners[r.slot].add((r.source, r.block))
        assert all(len(x) == 1 for x in owners.values())
    assert mixing.mix(nothing).count() == 0


def test_blocks_follow_the_shuffled_order(docs, monkeypatch):
    text = {r.doc_id: r for r in docs.collect()}
    for rows in (50_000, 10):
        monkeypatch.setattr(mixing, "BUCKET_ROWS", rows)
        out = mixing.blocks(docs, 3000).collect()
        by = defaultdict(list)
        for r in out:
            by[r["__source"]].append(r)
        for own in by.values():
            run = 0
            for r in sorted(own, key=lambda r: (r["__order"], r.doc_id)):
                assert r["__block"] == run // 3000
                run += len(text[r.doc_id].text)


def test_ordered(docs, messy):
    for df in (docs, messy):
        out = mixing.ordered(df)
        assert out.columns == df.columns and sorted(map(str, out.collect())) == sorted(map(str, df.collect()))
    slot = {r.doc_id: r.slot for r in mixing.mix(docs).collect()}
    got = [slot[r.doc_id] for r in mixing.ordered(docs).collect()]
    assert got == sorted(got)


def test_sources_stay_within_a_block_of_their_weights(spark):
    weights = {f"s{i}": 0.67 / 299 for i in range(299)} | {"big": 0.33}
    whole, total = mixing.exact_shares(weights)
    plan = mixing.schedule(whole, total, {s: int(w * 20_000) for s, w in weights.items()})
    for s, at in plan.items():
        share = weights[s] / sum(weights.values())
        assert all(abs(j + 1 - share * (t + 1)) < 1 + 1e-6 for j, t in enumerate(at))
    rows = [(i, "a" if i % 3 else "b", "x" * 10) for i in range(6000)]
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, source string, text string"), {"a": 0.7, "b": 0.3}, block_chars=10).collect()
    first = [r for r in out if r.slot < 5000]
    assert len(out) == 6000 and abs(sum(r.source == "b" for r in first) - 1500) <= 1


def plain(rows, weights, block_chars, seed=42):
    """(slot, release, deadline) of every (doc_id, source, size) row, worked out slot by slot over all sources."""
    import hashlib

    by, block = defaultdict(list), {}
    for i, s, n in rows:
        by[s].append((hashlib.md5(f"{seed}:{i}".encode()).hexdigest(), i, n))
    counts = {}
    for s, own in by.items():
        run = 0
        for _, i, n in sorted(own):
            block[i] = run // block_chars
            run += n
        counts[s] = max(block[i] for _, i, _ in own) + 1
    total = sum(map(Fraction, weights.values()))
    share = {s: Fraction(weights[s]) / total for s in by}
    sent, at, t = dict.fromkeys(by, 0), {}, 0
    while any(sent[s] < counts[s] for s in by):
        ready = [(-(-(sent[s] + 1) // share[s]), s) for s in by if sent[s] < counts[s] and sent[s] // share[s] <= t]
        if ready:
            deadline, s = min(ready, key=lambda x: (x[0], f"s{x[1]}"))
            at[s, sent[s]] = (t, sent[s] // share[s], deadline)
            sent[s] += 1
        t += 1
    return {i: (block[i], *at[s, block[i]]) for i, s, _ in rows}


def test_query_is_the_plain_form(docs):
    rows = [(r.doc_id, r.source, len(r.text or "")) for r in docs.collect()]
    r = random.Random(4)
    given = {s: r.random() + 0.1 for s in {s for _, s, _ in rows}}
    sizes = defaultdict(int)
    for _, s, n in rows:
        sizes[s] += n
    default = {s: round(max(1, n) ** 0.5 * (1 << 20)) / (1 << 20) for s, n in sizes.items()}
    for weights, used in ((given, given), (None, default)):
        got = mixing.mix(docs, weights, block_chars=2000).collect()
        assert {r.doc_id: (r.block, r.slot, r.release, r.deadline) for r in got} == plain(rows, used, 2000)


def test_odd_sources_and_blocks(spark, monkeypatch):
    rows = [(1, None, "x" * 10), (2, "\x00none", "y" * 10), (3, "n", "z" * 10), (4, "", None)]
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, source string, text string"), {None: 1.0, "\x00none": 2.0, "n": 3.0, "": 1.0}, block_chars=10).collect()
    assert len(out) == 4 and len({r.slot for r in out}) == 4
    monkeypatch.setattr(mixing, "MAX_BLOCKS", 2)
    monkeypatch.setattr(mixing, "BLOCK_CHARS", 1)
    big = spark.createDataFrame([(i, "a", "x" * 10) for i in range(50)], "doc_id long, source string, text string")
    assert {r.block for r in mixing.mix(big).collect()} == {0, 1}


def test_more_sources_than_one_schedule_takes(spark, monkeypatch):
    """Two levels: every source stays within two blocks of its weight, and all rows stay."""
    weights = {f"s{i}": 1.0 + i % 5 for i in range(40)}
    rows = [(i * 100 + j, s, "x" * 10) for i, s in enumerate(weights) for j in range(int(weights[s]) * 20)]
    monkeypatch.setattr(mixing, "MAX_SOURCES", 10)
    monkeypatch.setattr(mixing, "GROUP_SOURCES", 8)
    out = mixing.mix(spark.createDataFrame(rows, "doc_id long, source string, text string"), weights, block_chars=10).collect()
    assert len(out) == len(rows) == len({r.slot for r in out})
    total = sum(weights.values())
    for s, w in weights.items():
        at = sorted(r.slot for r in out if r.source == s)
        assert all(abs(j + 1 - w / total * (t + 1)) < 2 for j, t in enumerate(at))
