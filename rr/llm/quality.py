"""Host-level quality rules: document rules first, then a verdict on the host that is joined back.

Document rules are counted on whole texts. Failures are summed by host; each host's failure rate is shrunk
towards the rate of all hosts with a beta prior fitted by moments to the hosts themselves, so that a host
with few documents isn't judged on them alone. A document is kept if it passes its own rules and the shrunk
rate of its host stays at or under ``host_limit``.

Nulls: a null text has no words and fails the word rule. Documents without a host form one host of their own
(joined null-safely). Repeated rows count as often as they occur and each gets its verdict. An empty table
gives an empty result. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.llm.words import batches, plain, small_batches, windows, word_hashes
from rr.plans.lineage import cut

WINDOW = 5
MAX_HOSTS_BROADCAST = 200_000
_IN_WORD = np.ones(256, bool)
_IN_WORD[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = False
_IN_WORD[0x80:0xC0] = False  # continuation bytes: one count for each code point
_COUNTED = np.flatnonzero(_IN_WORD)
_SYMBOLS = b"#*$%&|<>"
_BLANK = bytes([0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D])


def _repeated_words(hashes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """For each text the words that lie in a 5-word window found at least twice in it."""
    runs, at = windows(hashes, offsets, WINDOW)
    out = np.zeros(len(offsets) - 1, np.int64)
    for i in range(len(out)):
        own = runs[at[i] : at[i + 1]]
        if len(own) < 2:
            continue
        order = np.argsort(own, kind="stable")
        same = own[order[1:]] == own[order[:-1]]
        if same.any():
            twice = np.zeros(len(own), bool)
            twice[order[1:][same]] = True
            twice[order[:-1][same]] = True
            edge = np.zeros(len(own) + WINDOW, np.int64)
            edge[:-WINDOW] += twice
            edge[WINDOW:] -= twice
            out[i] = int((np.cumsum(edge)[:-1] > 0).sum())
    return out


def _dup_lines(text: bytes) -> int:
    lines = [x for x in text.split(b"\n") if x.strip(_BLANK)]
    return len(lines) - len(set(lines))


def _measure(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in source:
        for a, b in batches(batch.column(2)):
            part = batch.slice(a, b - a)
            texts = [plain(t) for t in part.column(2).to_pylist()]
            hashes, offsets = word_hashes(texts)
            n_words = np.diff(offsets)
            chars = [int(np.bincount(np.frombuffer(t, np.uint8), minlength=256)[_COUNTED].sum()) for t in texts]
            symbols = [len(t) - len(t.translate(None, _SYMBOLS)) for t in texts]
            repeat = _repeated_words(hashes, offsets)
            failed = (n_words < 10) | (100 * repeat > 20 * n_words)
            yield pa.RecordBatch.from_arrays(
                [part.column(0), part.column(1), pa.array(n_words), pa.array(chars, pa.int64()), pa.array(symbols, pa.int64()), pa.array([_dup_lines(t) for t in texts], pa.int64()), pa.array(repeat), pa.array(failed)],
                ["doc_id", "host", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"],
            )


def document_rules(docs: DataFrame, host: str = "source") -> DataFrame:
    """Counts of every whole text and whether it fails the document rules."""
    small_batches(docs.sparkSession)
    schema = "doc_id long, host string, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean"
    picked = docs.select(F.col("doc_id").cast("long"), F.col(host).cast("string").alias("host"), F.col("text").cast("string"))
    return picked.mapInArrow(_measure, schema)


def host_verdicts(rules: DataFrame, host_limit: float = 0.5) -> DataFrame:
    """host, host_docs, host_fails, host_rate (shrunk) and host_failed for every host of ``rules``.

    The prior beta(a, b) has the mean and, where it is wider than chance alone, the variance of the hosts'
    own rates; with one host, or none wider than chance, it has the weight of ``10`` documents.
    """
    hosts = rules.groupBy("host").agg(F.count("*").alias("host_docs"), F.sum(F.col("base_failed").cast("long")).alias("host_fails"))
    rate = F.col("host_fails") / F.col("host_docs")
    m, v, n = hosts.agg(F.sum("host_fails") / F.sum("host_docs"), F.var_samp(rate), F.avg(1 / F.col("host_docs"))).first()
    m, weight = m or 0.0, 10.0
    if v is not None and 0 < m < 1:
        between = v - m * (1 - m) * n
        if between > 0:
            weight = max(m * (1 - m) / between - 1, 1e-6)
    shrunk = (F.col("host_fails") + m * weight) / (F.col("host_docs") + weight)
    return hosts.select("host", "host_docs", "host_fails", shrunk.alias("host_rate"), (shrunk > host_limit).alias("host_failed"))


def host_quality(docs: DataFrame, host: str = "source", host_limit: float = 0.5) -> DataFrame:
    """Every row's counts with ``base_failed``, its host's verdict and ``kept``."""
    rules = cut(document_rules(docs, host), "rules")
    hosts = cut(host_verdicts(rules, host_limit), "hosts")
    small = hosts.limit(MAX_HOSTS_BROADCAST + 1).count() <= MAX_HOSTS_BROADCAST
    h = hosts.withColumnRenamed("host", "of_host")
    joined = rules.join(F.broadcast(h) if small else h, F.col("host").eqNullSafe(F.col("of_host")), "left")
    return joined.drop("of_host").withColumn("kept", ~F.col("base_failed") & ~F.col("host_failed"))
