import math
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from rr.llm import langid, queries


def words(text):
    return re.findall(r"[^\W\d_]+", re.sub(r"[²³¹¼-¾]", " ", (text or "").lower()))


def counted(rows):
    """Counts by size (0: words) of what the model learns from (text, lang) rows."""
    langs = sorted({lang for t, lang in rows if words(t)})
    tables = [{} for _ in range(langid.MAX_GRAM + 1)]
    for text, lang in rows:
        for w in words(text):
            marked = f"<{w}>"
            for k, table in enumerate(tables):
                for x in [w] if k == 0 else [marked[i : i + k] for i in range(len(marked) - k + 1)]:
                    table.setdefault(x, Counter())[lang] += 1
    return langs, tables


def brute(rows):
    """A function from a text to its language and score, learned from (text, lang) rows."""
    langs, tables = counted(rows)
    totals = [{x: sum(c[x] for c in t.values()) for x in langs} for t in tables]
    log = lambda k, x: [math.log((tables[k][x][g] + 0.5) / (totals[k][g] + 0.5 * len(tables[k]))) for g in langs]

    def evidence(w):
        if w in tables[0]:
            return log(0, w)
        marked, got = f"<{w}>", []
        for i in range(len(marked)):
            k = next((k for k in range(min(langid.MAX_GRAM, len(marked) - i), 0, -1) if marked[i : i + k] in tables[k]), None)
            if k:
                got.append(log(k, marked[i : i + k]))
        return [sum(c) * min(1, 3 / len(got)) for c in zip(*got)] if got else [0.0] * len(langs)

    def predict(text):
        if not words(text) or not langs:
            return "und", 0.0
        total = [sum(c) for c in zip(*(evidence(w) for w in words(text)))]
        p = [math.exp(x - max(total)) for x in total]
        return langs[p.index(max(p))], max(p) / sum(p)

    return predict


def test_held_out(spark):
    sf = "/root/testdata/sf0.01"
    out = queries.op9_langid(spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id")
    right, n, low, high = out.where("held_out").agg(F.sum((F.col("lang") == F.col("lang_pred")).cast("int")), F.count("*"), F.min("score"), F.max("score")).first()
    assert n > 250 and right / n > 0.95 and low >= 0 and high <= 1


def test_query_is_the_plain_form(spark, sf, docs):
    import zlib

    rows = [(r.doc_id, r.text, r.lang) for r in docs.collect()]
    predict = brute([(t, lang) for i, t, lang in rows if lang is not None and t is not None and zlib.crc32(str(i).encode()) % 3 != 1])
    got = {r.doc_id: r for r in queries.op9_langid(spark, sf).collect()}
    for i, t, _ in rows:
        lang, score = predict(t)
        assert got[i].lang_pred == lang and got[i].score == pytest.approx(score, abs=1e-6) and got[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1)


def test_edges(messy, nothing, docs, monkeypatch):
    model = langid.train(docs)
    got = langid.predict(messy, model)
    assert set(got.columns) == set(messy.columns) | {"lang_pred"} and got.count() == messy.count()
    by = {r.doc_id: r for r in got.collect()}
    assert by[3].lang_pred == by[4].lang_pred == by[5].lang_pred == by[14].lang_pred == "und" and by[4]["score"] == 0
    none = langid.train(nothing)
    assert {r.lang_pred for r in langid.predict(messy, none).collect()} == {"und"}
    assert langid.predict(nothing, model).count() == 0
    texts = [r.text for r in messy.collect()]
    whole = model.predict(texts)
    monkeypatch.setattr(langid, "BLOCK_CHARS", 50)  # blocks and long texts are cut where there is no letter
    small = model.predict(texts)
    assert whole[0] == small[0] and np.allclose(whole[1], small[1])


def test_the_whole_sample_is_learned(spark):
    """Neither a large language nor a count takes a word or n-gram of another language out of the model."""
    letters = lambda i: "".join(chr(97 + i // 26**j % 26) for j in range(4))
    big = [" ".join(letters(i) + "q" for i in range(at, at + 1000)) for at in range(0, 70_000, 1000)]
    rows = [(i, f"{t} {t} {t}", "en") for i, t in enumerate(big)] + [(1000, "zyzzy zyzzy ok once", "xx"), (1001, "aaaaq", "xx")]
    m = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    row = lambda w: int(langid._find(m.word_keys, np.array([langid.hash_of(w)], np.uint64))[0])
    assert len(m.word_keys) == 70_000 + 3 and row("once") >= 0 and langid.hash_of("<once") in set(m.gram_keys[5].tolist())
    (en, xx), (en2, xx2) = m.word_rows[row("aaaaq")], m.word_rows[row("aaabq")]
    assert xx > xx2 and en == en2


def test_sample_by_language(spark):
    assert langid._quotas({"a": 100_000, "b": 10, "c": 5000}, 8000) == {"b": 10, "a": 3995, "c": 3995}
    df = spark.range(20_000).selectExpr("id as doc_id", "'t' as text", "if(id % 100 = 0, 'b', 'a') as lang")
    got = {r.lang: r["count"] for r in langid._sample(df, {"a": 19_800, "b": 200}, 1000).groupBy("lang").count().collect()}
    assert got["b"] == 200 and abs(got["a"] - 800) < 150
