import corpus_pipeline as cp
from pyspark.sql import functions as F

COLS = cp.COLUMNS


def test_run(spark, sf, docs):
    out = cp.run(spark, sf)
    assert out.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert 0 < out.count() == out.select("doc_id").distinct().count() <= docs.count()


def test_stages(spark, sf, messy):
    rows = messy.select(*COLS, F.lit("extra").alias("ids"), F.lit(1).alias("component_id"))
    at = rows
    for i, (_, stage) in enumerate(cp.STAGES):
        at = stage(spark, at, sf)
        if i < len(cp.STAGES) - 1:
            assert at.columns == COLS
        at = spark.createDataFrame(at.collect(), at.schema)
        if i == 0:
            assert at.where("doc_id in (3, 4, 5, 14)").count() == 0 and at.where("doc_id = 8").count() == 1
        if i == 1:
            assert sorted(r.doc_id for r in at.where("doc_id in (1, 2, 9)").collect()) == [1]
        if i == 2:
            assert "AKIA" not in at.where("doc_id = 7").first().text and "[secret]" in at.where("doc_id = 7").first().text
    assert at.count() > 5
    empty = spark.createDataFrame([], rows.schema)
    for _, stage in cp.STAGES:
        empty = stage(spark, empty, sf)
    assert empty.count() == 0


def plain(rows):
    """Rows of the pipeline, each stage by its brute-force form on all that the one before kept."""
    import hashlib

    import numpy as np
    import sentencepiece

    from tests.llm import test_langid, test_near_dup, test_secrets

    predict = test_langid.brute([(r.text, r.lang) for r in rows if r.text is not None and r.lang is not None and r.doc_id is not None])
    rows = [r for r in rows if (lambda p: p[0] != "und" and p[1] >= cp.LEAST_SCORE)(predict(r.text))]
    group = test_near_dup.brute([(r.doc_id, r.text) for r in rows if r.doc_id is not None], 5)
    kept = {(r.doc_id, r.text) for r in rows if r.doc_id is not None and group[r.doc_id][1] == r.doc_id}
    texts = sorted(kept) + [(None, r.text) for r in rows if r.doc_id is None]
    sp = sentencepiece.SentencePieceProcessor(model_file=cp.MODEL_PATH)
    out = []
    for i, t in texts:
        t = test_secrets.plainly(t, test_secrets.every(t)) if test_secrets.every(t) else t
        ids = sp.encode(t, add_bos=True, add_eos=True)
        out.append((str(i), len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest()))
    return sorted(out)


def test_run_is_the_plain_form(spark, sf, docs, messy, tmp_path):
    assert sorted((str(r.doc_id), r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in cp.run(spark, sf).collect()) == plain(docs.collect())
    messy.select(*COLS).write.parquet(f"{tmp_path}/documents.parquet")
    got = sorted((str(r.doc_id), r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in cp.run(spark, str(tmp_path)).collect())
    assert got == plain(messy.collect())
