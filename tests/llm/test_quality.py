import re
from collections import Counter

from rr.llm import quality


def brute(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    runs = [tuple(words[i : i + 5]) for i in range(len(words) - 4)]
    often = {r for r, n in Counter(runs).items() if n > 1}
    covered = {j for i, r in enumerate(runs) if r in often for j in range(i, i + 5)}
    n = len(words)
    return n, sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered), n < 10 or 100 * len(covered) > 20 * n


def check(df):
    got = quality.document_rules(df).collect()
    want = Counter((r.doc_id, *brute(r.text)) for r in df.select("doc_id", "text").collect())
    assert Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == want


def test_rules(docs, messy):
    check(docs)
    check(messy)


def test_hosts(messy, nothing, spark):
    out = quality.host_quality(messy).collect()
    assert len(out) == messy.count()
    assert all(not r.kept for r in out if r.base_failed)
    assert quality.host_quality(nothing).count() == 0
    bad = [(i, "x", "bad") for i in range(60)] + [(100 + i, " ".join(f"w{i}{j}" for j in range(30)), "good") for i in range(60)]
    bad += [(300, " ".join(f"z{j}" for j in range(30)), "bad")]
    out = {r.doc_id: r.kept for r in quality.host_quality(spark.createDataFrame(bad, "doc_id long, text string, source string")).collect()}
    assert out[100] and not out[300] and not out[0]
