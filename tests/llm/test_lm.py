import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from rr.llm import langid, lm


def words(t):
    return [*re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")), None]


def check(df):
    rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
    out_of = lambda i: i is not None and zlib.crc32(str(i).encode()) % 10 == 0
    counts = Counter(w for i, t in rows if not out_of(i) for w in words(t))
    n, v = sum(counts.values()), len(counts)
    want = Counter()
    for i, t in rows:
        own = words(t)
        base = sum(math.log10((counts[w] + 0.1) / (n + 0.1 * (v + 1))) for w in own)
        want[i, out_of(i), len(own), sum(counts[w] > 0 for w in own), n, round(base, 4)] += 1
    got = lm.score_texts(df, lambda i: langid.held_out(i, 10, 0)).collect()
    assert Counter((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 4)) for r in got) == want
    assert all(r.score < 0 and math.isfinite(r.score) for r in got)


def test_base(docs, messy, nothing):
    check(docs)
    check(messy)
    assert lm.score_texts(nothing, lambda i: langid.held_out(i, 10, 0)).count() == 0


def toy():
    """Trigram automaton over three words, other, end and begin, from counted toy texts."""
    texts = [[0, 1, 2, 4], [0, 1, 0, 1, 4], [2, 2, 3, 4], [0, 1, 2, 2, 4]] * 3
    size, begin = 6, 5
    uni, bi, tri = Counter(), Counter(), Counter()
    for t in texts:
        s = [begin, *t]
        uni.update(t)
        bi.update(zip(s, s[1:]))
        tri.update(zip(s, s[1:], s[2:]))
    k2 = np.array(sorted(a * size + b for a, b in bi if bi[a, b] >= 3))
    c2 = np.array([bi[k // size, k % size] for k in k2])
    at = {k: i for i, k in enumerate(k2.tolist())}
    kept = {at[a * size + b] * size + c: n for (a, b, c), n in tri.items() if n >= 3 and a * size + b in at and b * size + c in at}
    k3 = np.array(sorted(kept))
    total = sum(uni.values())
    unigram = np.array([(uni[w] + 0.1) / (total + 0.5) if w != begin else 0 for w in range(size)])
    context = np.array([uni[w] for w in range(size)])
    context[begin], context[4] = len(texts), 0
    return lm.Automaton.of(size, unigram, [(k2, c2), (k3, np.array([kept[k] for k in k3]))], context, begin), size, begin


def one_step(m, state, symbol):
    s, p = m.step(np.array([state]), np.array([symbol]))
    return int(s[0]), float(p[0])


def walked(m, symbols):
    row = np.array([m.begin, *symbols])
    return float(m.walk(row, m.tape_of(row)).sum())


def test_automaton_is_a_distribution():
    m, size, begin = toy()
    seen, todo = set(), [1 + begin]
    while todo:
        s = todo.pop()
        if s in seen:
            continue
        seen.add(s)
        steps = [one_step(m, s, w) for w in range(size) if w != begin]
        assert sum(10**p for _, p in steps) == pytest.approx(1)
        todo += [t for w, (t, _) in zip([w for w in range(size) if w != begin], steps) if w != 4]
    assert len(seen) > 6


def test_walks_together_are_single_steps():
    m, size, begin = toy()
    r = np.random.default_rng(2)
    texts = [[*r.integers(0, 4, r.integers(0, 30)).tolist(), 4] for _ in range(200)]
    flat = np.array([s for t in texts for s in [begin, *t]])
    want = []
    for t in texts:
        state = 1 + begin
        want.append(0.0)
        for w in t:
            state, p = one_step(m, state, w)
            want.append(p)
    for width in (1, 2, 7, 128, 10_000):
        assert m.walk(flat, m.tape_of(flat), width) == pytest.approx(want)
    assert walked(m, [0, 1, 2, 2, 4]) > walked(m, [2, 1, 0, 2, 4])


def plain_model(texts, order=3):
    """A function from words to their log10 probability, by the recursion over counts in dictionaries."""
    grams = [Counter() for _ in range(order + 1)]
    for t in texts:
        s = ["<begin>", *t]
        for k in range(1, order + 1):
            grams[k].update(tuple(s[i : i + k]) for i in range(len(s) - k + 1))
    total = sum(n for g, n in grams[1].items() if g != ("<begin>",))
    kinds = len([g for g in grams[1] if g != ("<begin>",)])
    kept = [None, grams[1]]
    mass = [None]
    for k in range(2, order + 1):
        kept.append({g: n for g, n in grams[k].items() if n > 1 and (k == 2 or (g[:-1] in kept[k - 1] and g[1:] in kept[k - 1])) and (k > 2 or (grams[1][g[:1]] > 1 and grams[1][g[1:]] > 1))})
        of = Counter()
        for g, n in kept[k].items():
            of[g[:-1]] += n - 0.5
        mass.append(of)

    def prob(context, w):
        if not context:
            return (grams[1][(w,)] + 0.1) / (total + 0.1 * (kinds + 1))
        k = len(context) + 1
        lower = prob(context[1:], w)
        if k > 2 and context not in kept[k - 1] or k == 2 and not grams[1][context]:
            return lower
        times = (kept[k - 1] if k > 2 else grams[1])[context]
        return max(kept[k].get((*context, w), 0.5) - 0.5, 0) / times + (1 - mass[k - 1][context] / times) * lower

    def score(t):
        s = ["<begin>", *t]
        return sum(math.log10(prob(tuple(s[max(0, i - order + 1) : i]), s[i])) for i in range(1, len(s)))

    return score


def test_scores_are_the_plain_recursion(docs, messy):
    out_of = lambda i: i is not None and zlib.crc32(str(i).encode()) % 10 == 0
    for df in (docs, messy):
        rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
        score = plain_model([words(t) for i, t in rows if not out_of(i)])
        want = sorted((str(i), round(score(words(t)), 3)) for i, t in rows)
        got = lm.score_texts(df, lambda i: langid.held_out(i, 10, 0)).collect()
        assert [x[0] for x in want] == [x[0] for x in sorted((str(r.doc_id), round(r.score, 3)) for r in got)]
        assert [x[1] for x in want] == pytest.approx([x[1] for x in sorted((str(r.doc_id), round(r.score, 3)) for r in got)], abs=2e-3)


def test_model_beats_unigrams(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = lm.score_texts(df, lambda i: langid.held_out(i, 10, 0)).where("held_out")
    score, base = out.selectExpr("sum(score)", "sum(base_score)").first()
    assert score > base


def test_model_keeps_what_a_small_corpus_taught(spark):
    """Scores are those of one automaton with every n-gram seen twice, however large the corpus around it is."""
    texts = ["p q r s", "p q r s", "p q r t", "q r s p", "u v w", "u v w x"] + [f"a b {' '.join(f'c{i}_{j}' for j in range(40))}" for i in range(8000)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    got = {r.doc_id: r.score for r in lm.score_texts(df, lambda i: i == 3).collect()}
    train = [[*t.split(), None] for i, t in enumerate(texts) if i != 3]
    names = {w: i for i, w in enumerate(sorted({w for t in train for w in t if w}))}
    end, begin, size = len(names), len(names) + 1, len(names) + 2
    uni, bi, tri = Counter(), Counter(), Counter()
    for t in train:
        s = [begin, *(end if w is None else names[w] for w in t)]
        uni.update(s[1:])
        bi.update(zip(s, s[1:]))
        tri.update(zip(s, s[1:], s[2:]))
    total, kinds = sum(uni.values()), len(uni)
    k2 = np.array(sorted(a * size + b for (a, b), n in bi.items() if n > 1))
    at = {k: i for i, k in enumerate(k2.tolist())}
    kept = {at[a * size + b] * size + c: n for (a, b, c), n in tri.items() if n > 1}
    k3 = np.array(sorted(kept))
    unigram = np.array([(uni[w] + 0.1) / (total + 0.1 * (kinds + 1)) if w != begin else 0 for w in range(size)])
    context = np.array([uni[w] if w < end else len(train) if w == begin else 0 for w in range(size)])
    m = lm.Automaton.of(size, unigram, [(k2, np.array([bi[k // size, k % size] for k in k2.tolist()])), (k3, np.array([kept[k] for k in k3.tolist()]))], context, begin)
    for i in range(6):
        assert got[i] == pytest.approx(walked(m, [*(names[w] for w in texts[i].split()), end]))
    assert got[0] > got[3]
