"""Five stages from raw documents to token ids; each works on all rows that the stage before it kept.

Stages write Parquet and read it again. All but the last return the columns of ``documents``. Rejected are only
texts in which no language is found, and all but one document of each near-duplicate group; secrets are replaced
inside texts that hold them; the mixture orders rows and drops none.
"""

from __future__ import annotations

from rr import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rr.llm import langid, mixing, near_dup, piece_bpe, secrets
from rr.plans.lineage import cut, scratch_path

MODEL_PATH = _tokenizer_assets.path("piece_bpe_32k.model")
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
LEAST_SCORE = 0.3


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop rows whose text has no letter or no language; learned from the stage's own labelled rows."""
    docs = docs.select(COLUMNS)
    model = langid.train(docs)
    return langid.predict(docs, model).where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select(COLUMNS)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep the document of least id of each group of five-word shingle sets at 0.8 or more, and rows without id.

    Of rows alike in id and text one stays; a document that has several texts keeps each of them once.
    """
    docs = docs.select(COLUMNS)
    groups = cut(near_dup.near_duplicates(docs), "groups")
    gone = groups.where("not kept").select("doc_id").distinct()
    once = docs.join(near_dup.sent(gone), "doc_id", "left_anti").select(COLUMNS)
    again = cut(groups.where("kept and doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"), "again")
    if not again.limit(1).count():
        return once
    again = near_dup.sent(again)
    twice = once.join(again, "doc_id", "left_semi").select(COLUMNS).withColumn("address", F.sha2(F.coalesce("text", F.lit("")), 256))
    return once.join(again, "doc_id", "left_anti").select(COLUMNS).union(twice.dropDuplicates(["doc_id", "address"]).select(COLUMNS))


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace every secret in the texts by a mark; no row goes."""
    docs = docs.select(COLUMNS)
    rows = secrets.redacted(docs, cut(secrets.scan_unseen(docs), "ledger"))
    n_chars = F.when(F.col("found").isNotNull(), F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return rows.withColumn("n_chars", n_chars).select(COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, laid out in the order of the proportionate-fair mixture."""
    return mixing.ordered(docs.select(COLUMNS))


def token_digests(tokens: DataFrame) -> DataFrame:
    """doc_id, n_tokens, ids_sha256 and decoded_sha256 of tokenised rows."""
    return tokens.select("doc_id", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.encode("decoded", "UTF-8"), 256).alias("decoded_sha256"))


def tokenize_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids and decoded texts of all rows, as digests."""
    return token_digests(piece_bpe.tokenize(docs, MODEL_PATH))


STAGES = [
    ("language ID", identify_language),
    ("MinHash near-dedup", drop_near_duplicates),
    ("secret scans", redact_secrets),
    ("mixing sources to target weights", mix_sources),
    ("SentencePiece encoding and decoding", tokenize_pieces),
]
#: Language ID and near-dedup have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        path = scratch_path(spark, f"stage{i}")
        out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
    return docs
