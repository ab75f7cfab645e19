"""Queries of the training-data operators over whole tables, with production parameters, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

import corpus_pipeline
from rr.llm import fingerprint, langid, licenses, lm, mixing, near_dup, piece_bpe, quality, secrets, warc
from rr.llm import oracles
from rr.plans.lineage import scratch_path


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_host_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = quality.host_quality(_docs(spark, sf_dir))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "host_docs", "host_fails")


def op2_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(_docs(spark, sf_dir), shingle=4, percent=80)


def op3_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = secrets.document_secrets(_docs(spark, sf_dir))
    count = lambda i: F.size(F.filter("found", lambda x: x["rank"] == i)).cast("long")
    base = F.filter("found", lambda x: x["rank"] < secrets.BASE_KINDS)
    return rows.select("doc_id", *(count(i).alias(f"n_{secrets.KINDS[i].name}") for i in range(secrets.BASE_KINDS)), F.sha2(secrets.as_text(base), 256).alias("base_sha256"), secrets.as_text(F.col("found")).alias("spans"))


def op4_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.probe(_docs(spark, sf_dir))


def op5_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.detect(_docs(spark, sf_dir)).drop("detections")


def op6_piece_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = piece_bpe.tokenize(_docs(spark, sf_dir), corpus_pipeline.MODEL_PATH)
    return corpus_pipeline.token_digests(rows)


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "warc")
    warc.write_archive(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    return warc.read_archive(spark, path).drop("header")


def op8_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm.score_texts(_docs(spark, sf_dir), lambda i: langid.held_out(i, 10, 0))


def op9_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _docs(spark, sf_dir).select("doc_id", "text", "lang").withColumn("held_out", langid.held_out(F.col("doc_id"), 3, 1))
    model = langid.train(docs.where("not held_out"))
    return langid.predict(docs.select("doc_id", "held_out", "text"), model).select("doc_id", "held_out", "lang_pred", "score")


def op10_pfair_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_docs(spark, sf_dir)).drop("__order")


QUERIES = {f.__name__: f for f in (op1_host_quality, op2_near_dup, op3_secrets, op4_fingerprint, op5_licenses, op6_piece_bpe, op7_warc, op8_lm_score, op9_langid, op10_pfair_mix)}
QUERIES["pipeline"] = corpus_pipeline.run
ORACLES = {k: v for k, v in {**oracles.SQL, "pipeline": corpus_pipeline.ORACLE_SQL}.items() if v}
