import hashlib
import unicodedata

from rr.llm import fingerprint


def check(df):
    rows = sorted((r.doc_id, r.text or "") for r in df.select("doc_id", "text").distinct().collect() if r.doc_id is not None)
    after = {}
    ids = sorted({i for i, _ in rows})
    least = {}
    for i, t in rows:
        least.setdefault(i, t)
    for n, i in enumerate(ids):
        after[i] = least[ids[(n + 1) % len(ids)]]
    got = fingerprint.probe(df).collect()
    assert len(got) == df.count()
    by_text = {}
    texts = dict(rows)
    for r in got:
        if r.doc_id is None:
            continue
        t = texts[r.doc_id]
        k = len(t) // 2
        changed = t[: len(t) - k] + after[r.doc_id][:k]
        assert (r.n_chars, r.edited_sha256) == (len(t), hashlib.sha256(changed.encode()).hexdigest())
        by_text.setdefault(t, set()).add(r.fingerprint)
        if changed == t:
            assert r.near_edited == 1.0
    assert all(len(x) == 1 for x in by_text.values())


def test_probe(docs, messy, nothing, spark, monkeypatch):
    check(docs)
    check(messy)
    assert fingerprint.probe(nothing).count() == 0
    monkeypatch.setattr(fingerprint, "BUCKET_ROWS", 7)
    check(docs)
    check(messy)
    monkeypatch.setattr(fingerprint, "BUCKET_ROWS", 1)
    check(docs)
    check(docs.limit(1))


def test_canonical(spark):
    same = [("é A \n b ", "É a b"), ("ﬁne", "fine"), ("Ｆｕｌｌ", "full"), ("ậ", "ậ")]
    rows = spark.createDataFrame([(i, x) for i, p in enumerate(same) for x in p], "doc_id long, text string")
    got = {}
    for r in fingerprint.fingerprints(rows).collect():
        got.setdefault(r.doc_id, set()).add(r.fingerprint)
        assert len(r.fingerprint) == 32
    assert all(len(x) == 1 for x in got.values()) and len({min(x) for x in got.values()}) == len(same)
    form = rows.select(fingerprint.canonical(rows.text)).collect()
    assert [r[0] for r in form] == [" ".join(unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", x).casefold()).split()) for p in same for x in p]


def test_groups(messy, nothing):
    got = {(r.doc_id, r.first_doc_id) for r in fingerprint.exact_groups(messy).collect()}
    assert (2, 1) in got and (1, 1) in got and (2**40, -5) in got
    assert fingerprint.exact_groups(messy).count() == messy.count() and fingerprint.exact_groups(nothing).count() == 0


def test_query_groups(spark, docs, messy):
    """first_doc_id of the query is the least id with the same canonical text."""
    for df in (docs, messy):
        form = lambda t: " ".join(unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", t or "").casefold()).split())
        least = {}
        for r in df.select("doc_id", "text").collect():
            if r.doc_id is not None:
                least[form(r.text)] = min(r.doc_id, least.get(form(r.text), r.doc_id))
        got = fingerprint.probe(df).collect()
        texts = {}
        for r in df.select("doc_id", "text").collect():
            texts.setdefault(r.doc_id, set()).add(least.get(form(r.text)))
        assert len(got) == df.count() and all(r.first_doc_id in texts[r.doc_id] for r in got)


def test_a_hot_id_and_many_nameless(spark, monkeypatch):
    rows = [(5, "same text here")] * 40 + [(None, f"n{i}") for i in range(40)] + [(i, f"t {i}") for i in range(10, 40)] + [(5, "other")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    check(df.where("doc_id is null or doc_id <> 5 or text <> 'other'"))
    monkeypatch.setattr(fingerprint, "BUCKET_ROWS", 4)
    monkeypatch.setattr(fingerprint, "MAX_SENT", 0)
    assert fingerprint.probe(df).count() == len(rows)
    check(df.where("doc_id is null or doc_id <> 5 or text <> 'other'"))


def test_clashing_buckets(spark, messy, monkeypatch):
    """Different texts with one fingerprint are told apart by their bytes."""
    from pyspark.sql import functions as F

    monkeypatch.setattr(fingerprint, "digest", lambda form: F.substring(F.md5(form), 1, 1))
    rows = [(i, f"text {i % 30}") for i in range(90)]
    got = {(r.doc_id, r.first_doc_id) for r in fingerprint.exact_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(i, i % 30) for i in range(90)}
