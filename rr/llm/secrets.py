"""Secret scans over an incremental ledger of contents, in DataFrame functions only.

Every version of a file or document is addressed by the SHA-256 of its text. A ledger holds the pairs of
(content, rule version) that were scanned; a run scans only contents whose pair is missing, each once however
many paths and versions carry it, and joins findings back to all of them. Findings are spans ``kind:start:end`` in
code points, end exclusive, ordered by start and then by kind as listed in ``KINDS``.

Which row of a content is scanned is decided on narrow rows (address and a hash of the other columns), so texts
stay where they are read while the repeated contents are few (``MAX_SENT``); beyond that they are joined by address.

Positions come from two passes of the JVM's regular expressions: the matches in order, and the stretches between
them; running lengths, summed in chunks so that many matches in one text stay cheap, give the starts. No Python
runs on the executors.

Nulls: a null text is scanned as an empty one; null paths are carried along. Repeated rows each get the findings.
An empty table gives an empty result. Long texts take memory in proportion, and time nearly so. Columns named like
the results (``blob``, ``found``) are replaced; all others are carried along.
"""

from __future__ import annotations

from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rr.plans.lineage import cut


class Kind(NamedTuple):
    name: str
    pattern: str
    at_least: int  # characters of the group that decides
    group: int
    gate: str  # a cheap pattern that every matching text holds


# Fixed values of the contract (the first three) and public token formats.
KINDS = [
    Kind("assign", r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 6, 1, r"[:=]"),
    Kind("access", r"AKIA[A-Z0-9]+", 20, 0, r"AKIA"),
    Kind("hex", r"[0-9a-f]+", 24, 0, r"[0-9a-f]{24}"),
    Kind("pem", r"-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----[^-]*(?:-----END [A-Z ]{0,20}PRIVATE KEY-----)?", 20, 0, r"PRIVATE KEY-----"),
    Kind("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 20, 0, r"eyJ[A-Za-z0-9_-]{8}"),
    Kind("forge", r"(?:gh[pousr]_[A-Za-z0-9]{36}|github_pat_[A-Za-z0-9_]{22,}|glpat-[A-Za-z0-9_-]{20})", 20, 0, r"gh[pousr]_|github_pat_|glpat-"),
    Kind("chat", r"xox[abprs]-[A-Za-z0-9-]{10,}", 15, 0, r"xox[abprs]-"),
    Kind("mapkey", r"AIza[A-Za-z0-9_-]{35}", 39, 0, r"AIza"),
    Kind("pay", r"[sr]k_(?:live|test)_[A-Za-z0-9]{16,}", 24, 0, r"k_(?:live|test)_"),
    Kind("userinfo", r"[a-z][a-z0-9+.-]{1,15}://[^\s/:@]{1,64}:[^\s/@]{3,64}@", 10, 0, r"://"),
]
BASE_KINDS = 3
RULES_VERSION = "1"
MAX_SENT = 200_000  # addresses that may be broadcast, of 100 bytes or so each
MAX_SENT_SPANS = 2_000_000  # and spans with them
CHUNK, BLOCK = 128, 4096
_SPAN = "array<struct<start: int, rank: int, end: int>>"
_GAP = "array<struct<lo: int, hi: int>>"


def _let(value: Column, then: Callable[[Column], Column]) -> Column:
    """``then(value)`` with the value worked out once."""
    return F.transform(F.array(value), then)[0]


def _running(items: Column, step: Callable[[Column, Column], tuple[Column, Column]], kind: str) -> Column:
    """Struct (at, out): a number carried along an array from 0, and all that its steps emitted, in order.

    step(at, x) gives the next number and an array of type ``kind``. What is emitted is gathered in chunks, as every
    append copies what is there.
    """
    none = F.array().cast(kind)

    def inner(acc: Column, x: Column) -> Column:
        at, out = step(acc["at"], x)
        return F.struct(at.alias("at"), F.concat(acc["out"], out).alias("out"))

    def along(all_items: Column) -> Column:
        def chunk(acc: Column, i: Column) -> Column:
            part = F.aggregate(F.slice(all_items, i * CHUNK + 1, CHUNK), F.struct(acc["at"].alias("at"), none.alias("out")), inner)
            return _let(part, lambda p: F.struct(p["at"].alias("at"), F.concat(acc["out"], F.array(p["out"])).alias("out")))

        last = F.greatest(F.ceil(F.size(all_items) / CHUNK).cast("int") - 1, F.lit(0))
        start = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{kind}>").alias("out"))
        return F.aggregate(F.sequence(F.lit(0), last), start, chunk, lambda acc: F.struct(acc["at"].alias("at"), F.flatten(acc["out"]).alias("out")))

    return _let(items, along)


def _spans(text: Column, kind: Kind, rank: int) -> Column:
    """Spans (start, rank, end) of one kind; matches whose deciding group is too short are dropped."""
    # a hex run under the length can't overlap one that reaches it, so the shorter pattern is safe there
    pattern = r"[0-9a-f]{24,}" if kind.name == "hex" else kind.pattern
    whole = F.regexp_extract_all(text, F.lit(f"({pattern})"), F.lit(1))
    decides = F.regexp_extract_all(text, F.lit(f"({pattern})"), F.lit(kind.group + 1)) if kind.group else whole
    gaps = F.split(text, pattern, -1)
    lengths = F.arrays_zip(F.transform(gaps, F.length).alias("gap"), F.transform(whole, F.length).alias("hit"), F.transform(decides, F.length).alias("size"))
    none = F.array().cast(_SPAN)

    def step(at: Column, x: Column) -> tuple[Column, Column]:
        begin = at + x["gap"]
        end = begin + F.coalesce(x["hit"], F.lit(0))
        one = F.array(F.struct(begin.alias("start"), F.lit(rank).alias("rank"), end.alias("end")))
        return end, F.when(x["size"] >= kind.at_least, one).otherwise(none)

    return F.when(text.rlike(kind.gate) & text.rlike(pattern), _running(lengths, step, _SPAN)["out"]).otherwise(none)


def scan(texts: DataFrame, text: str = "text", kinds: list[Kind] = KINDS) -> DataFrame:
    """The input with ``found``: all spans of each text, sorted by start, then kind."""
    parts = [_spans(F.col(text), k, i) for i, k in enumerate(kinds)]
    return texts.withColumn("found", F.array_sort(F.flatten(F.array(*parts))))


def address(versions: DataFrame, text: str = "text") -> DataFrame:
    """The input with ``blob``, the content's address."""
    return versions.withColumn("blob", F.sha2(F.encode(F.coalesce(F.col(text).cast("string"), F.lit("")), "UTF-8"), 256))


def _sent(df: DataFrame, spans: str | None = None) -> DataFrame:
    """``df``, to be broadcast if it is within the bounds."""
    few = df.limit(MAX_SENT + 1).count() <= MAX_SENT
    if few and spans:
        few = (df.agg(F.sum(F.size(spans))).first()[0] or 0) <= MAX_SENT_SPANS
    return F.broadcast(df) if few else df


def scan_unseen(versions: DataFrame, ledger: DataFrame | None = None, text: str = "text", rules: str = RULES_VERSION) -> DataFrame:
    """New ledger rows (blob, rules, found) for contents of ``versions`` not in ``ledger`` under these rules.

    Of rows with one content, the one of least hash over its other columns is scanned.
    """
    rest = [F.col(f"`{c}`").cast("string") for c in versions.columns if c != text]
    content = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    rows = address(versions.select(content.alias("content"), (F.xxhash64(*rest) if rest else F.lit(0).cast("long")).alias("row")), "content")
    firsts = rows.groupBy("blob").agg(F.min("row").alias("first"), F.count("*").alias("n"))
    if ledger is None:
        again = _sent(cut(firsts.where("n > 1").select("blob", "first"), "repeated"))
        todo = rows.join(again, "blob", "left").where("first is null or row = first")
    else:
        new = firsts.join(ledger.where(F.col("rules") == rules).select("blob"), "blob", "left_anti")
        todo = rows.join(_sent(cut(new.select("blob", "first"), "unseen")), "blob").where("row = first")
    found = scan(todo.select("blob", "content"), "content").select("blob", "found")
    # rows alike in all columns are each scanned; one stays
    return found.groupBy("blob").agg(F.first("found").alias("found")).select("blob", F.lit(rules).alias("rules"), "found")


def append(ledger_path: str, versions: DataFrame, text: str = "text", rules: str = RULES_VERSION) -> DataFrame:
    """Scan what the ledger at a path has not seen, add it there, and return the whole ledger."""
    spark = versions.sparkSession
    try:
        old = spark.read.parquet(ledger_path)
        old.schema
    except Exception as e:  # no ledger yet
        if "PATH_NOT_FOUND" not in str(e) and "UNABLE_TO_INFER_SCHEMA" not in str(e):
            raise
        old = None
    scan_unseen(versions, old, text, rules).write.mode("append").parquet(ledger_path)
    return spark.read.parquet(ledger_path)


def dirty(ledger: DataFrame, rules: str = RULES_VERSION) -> DataFrame:
    """blob and found of the contents in which something was found; broadcast while they are few."""
    hits = ledger.where((F.col("rules") == rules) & (F.size("found") > 0))
    return _sent(hits.select("blob", "found"), "found")


def findings(versions: DataFrame, ledger: DataFrame, text: str = "text", rules: str = RULES_VERSION) -> DataFrame:
    """Every row of ``versions`` without its text, with ``blob`` and ``found`` (empty where nothing was found)."""
    left = address(versions, text).drop(text, "found")
    return left.join(dirty(ledger, rules), "blob", "left").withColumn("found", F.coalesce("found", F.array().cast(_SPAN)))


def as_text(found: Column, kinds: list[Kind] = KINDS) -> Column:
    """``kind:start:end`` of spans, comma-joined."""
    names = F.array(*(F.lit(k.name) for k in kinds))
    one = lambda x: F.concat_ws(":", F.element_at(names, x["rank"] + 1), x["start"].cast("string"), x["end"].cast("string"))
    return F.array_join(F.transform(found, one), ",")


def _piece(blocks: Column, lo: Column, hi: Column) -> Column:
    """Code points lo to hi of a text given as blocks of BLOCK code points."""
    first = F.floor(lo / BLOCK).cast("int")
    n = F.when(hi > lo, F.floor((hi - 1) / BLOCK).cast("int") - first + 1).otherwise(0)

    def part(b: Column, i: Column) -> Column:
        begin = (first + i) * BLOCK
        skip = F.greatest(lo - begin, F.lit(0))
        return F.substring(b, skip + 1, F.least(hi - begin, F.lit(BLOCK)) - skip)

    return F.array_join(F.transform(F.slice(blocks, first + 1, n), part), "")


def redact(text: Column, found: Column, mark: str = "[secret]") -> Column:
    """The text with every stretch covered by spans replaced by a mark."""
    none = F.array().cast(_GAP)

    def step(at: Column, x: Column) -> tuple[Column, Column]:
        gap = F.array(F.struct(at.alias("lo"), x["start"].alias("hi")))
        return F.greatest(at, x["end"]), F.when(x["start"] >= at, gap).otherwise(none)

    def join(blocks: Column) -> Column:
        def write(gaps: Column) -> Column:
            marked = F.transform(gaps["out"], lambda g: F.concat(_piece(blocks, g["lo"], g["hi"]), F.lit(mark)))
            return F.concat(F.array_join(marked, ""), _piece(blocks, gaps["at"], F.length(text)))

        return _let(_running(found, step, _GAP), write)

    blocks = F.regexp_extract_all(text, F.lit(f"(?s).{{1,{BLOCK}}}"), F.lit(0))
    return F.when(F.size(found) > 0, _let(blocks, join)).otherwise(text)


def redacted(docs: DataFrame, ledger: DataFrame, text: str = "text", rules: str = RULES_VERSION) -> DataFrame:
    """Every row of ``docs`` with its columns, secrets in ``text`` replaced, and ``found``."""
    rows = address(docs, text).drop("found").join(dirty(ledger, rules), "blob", "left")
    clean = F.when(F.col("found").isNotNull(), redact(F.col(text), F.col("found"))).otherwise(F.col(text))
    return rows.withColumn(text, clean).drop("blob")


def document_secrets(docs: DataFrame) -> DataFrame:
    """doc_id, blob and found for every row of ``docs``, through a ledger that starts empty."""
    docs = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    ledger = cut(scan_unseen(docs), "ledger")
    return findings(docs, ledger)
