"""Canonical exact digests of documents, in DataFrame functions only.

A text is brought to a canonical form (Unicode compatibility composition and full case folding by the JVM's own
library, white space runs as one space, none at the ends), and its fingerprint is two xxhash64 values of that form with
different seeds, 128 bits in all. Fingerprints that occur once need nothing more. Groups of equal ones are confirmed by
comparing the canonical bytes: the least and the greatest form of a group are equal in every group that is one; a
group in which they differ is split by form. Both are aggregated before the shuffle, so a group with any share of the
rows is no burden.

Null texts are empty; a null doc_id is carried along and never named as a group. Repeated rows are kept. An empty table
gives an empty result. Texts of any length are read whole. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from rr.plans.lineage import cut, shuffles_deleted

BUCKET_ROWS, MAX_BUCKETS = 4_000, 100_000
MAX_SENT = 200_000  # short keys that may be broadcast


def canonical(text: Column) -> Column:
    """The canonical form; equal texts, and texts equal but for form, case and spacing, have the same."""
    ascii_only = F.octet_length(text) == F.length(text)
    composed = lambda x: F.reflect(F.lit("com.ibm.icu.text.Normalizer"), F.lit("compose"), x, F.lit(True))
    folded = F.reflect(F.lit("com.ibm.icu.lang.UCharacter"), F.lit("foldCase"), composed(text), F.lit(True))
    return F.trim(F.regexp_replace(F.when(ascii_only, F.lower(text)).otherwise(composed(folded)), r"[\s\p{Z}\u0085]+", " "))


def digest(form: Column) -> Column:
    """128 bits of a canonical form as 32 hex digits."""
    wide = [F.lpad(F.hex(F.xxhash64(F.lit(seed), form)), 16, "0") for seed in (1, 2)]
    return F.lower(F.concat(*wide))


def fingerprints(docs: DataFrame, text: str = "text") -> DataFrame:
    """The input with ``fingerprint``."""
    return docs.withColumn("fingerprint", digest(canonical(F.coalesce(F.col(text).cast("string"), F.lit("")))))


def _sent(df: DataFrame) -> DataFrame:
    """``df``, to be broadcast if it has few rows."""
    return F.broadcast(df) if df.limit(MAX_SENT + 1).count() <= MAX_SENT else df


def exact_groups(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint and first_doc_id, the least id of the rows with the same canonical bytes, of every row."""
    form = canonical(F.coalesce(F.col("text").cast("string"), F.lit("")))
    forms = docs.select(F.col("doc_id").cast("long").alias("doc_id"), form.alias("form")).select("doc_id", digest(F.col("form")).alias("fingerprint"), "form")
    rows = cut(forms.select("doc_id", "fingerprint"), "prints")
    groups = rows.groupBy("fingerprint").agg(F.min("doc_id").alias("first_doc_id"), F.count("*").alias("n"))
    shared = _sent(cut(groups.where("n > 1").select("fingerprint"), "shared"))
    bytes_ = forms.join(shared, "fingerprint", "left_semi").groupBy("fingerprint").agg(F.min("form").alias("a"), F.max("form").alias("b"))
    clash = cut(bytes_.where("a <> b").select("fingerprint"), "clash")
    out = rows.join(groups.select("fingerprint", "first_doc_id"), "fingerprint")
    if not clash.limit(1).count():
        return out.select("doc_id", "fingerprint", "first_doc_id")
    own = forms.join(_sent(clash), "fingerprint", "left_semi")
    split = own.join(own.groupBy("fingerprint", "form").agg(F.min("doc_id").alias("first_doc_id")), ["fingerprint", "form"])
    cols = ["doc_id", "fingerprint", "first_doc_id"]
    return out.join(_sent(clash), "fingerprint", "left_anti").select(cols).union(split.select(cols))


def _bucket_of(value: Column, bounds: list[int]) -> Column:
    """How many of the ascending bounds are at most ``value``, by bisection; constant work a row but for a log."""
    if not bounds:
        return F.lit(0)
    array = F.array(*(F.lit(b) for b in bounds)) if len(bounds) < 64 else F.from_json(F.lit(str(bounds)), "array<long>")
    steps = F.sequence(F.lit(1), F.lit(len(bounds).bit_length() + 1))
    start = F.struct(F.lit(0).alias("lo"), F.lit(len(bounds)).alias("hi"))

    def halve(acc: Column, _: Column) -> Column:
        mid = ((acc["lo"] + acc["hi"]) / 2).cast("int")
        right = (acc["lo"] < acc["hi"]) & (F.element_at(array, F.least(mid + 1, F.lit(len(bounds)))) <= value)
        lo = F.when(right, mid + 1).otherwise(acc["lo"])
        hi = F.when((acc["lo"] < acc["hi"]) & ~right, mid).otherwise(acc["hi"])
        return F.struct(lo.alias("lo"), hi.alias("hi"))

    return F.aggregate(steps, start, halve, lambda acc: acc["lo"])


def with_next(docs: DataFrame) -> DataFrame:
    """doc_id, text and next_text of every row: the text of the next greater doc_id, the first after the last.

    Rows are dealt into buckets of ascending ids, cut at quantiles; the first id of each bucket is dealt to the
    bucket before it too, so every row meets its successor in one shuffle. Rows that share an id have the same
    successor, whose text is the least among its rows; those alike in id and text go as one. A null id has no
    successor, gets an empty one, and stays where it is.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    nameless, docs = docs.where("doc_id is null").select("doc_id", "text", F.lit("").alias("next_text")), docs.where("doc_id is not null")
    again = cut(docs.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"), "again")
    if again.limit(1).count():
        once = docs.join(_sent(again), "doc_id", "left_semi").groupBy("doc_id", "text").agg(F.count("*").alias("times"))
        docs = docs.join(_sent(again), "doc_id", "left_anti").withColumn("times", F.lit(1).cast("long")).unionByName(once)
    else:
        docs = docs.withColumn("times", F.lit(1).cast("long"))
    n = docs.count()
    parts = min(-(-n // BUCKET_ROWS), MAX_BUCKETS)  # their bounds are all that the driver holds
    bounds: list[int] = []
    if parts > 1:
        shares = [i / parts for i in range(1, parts)]
        bounds = sorted(set(docs.agg(F.percentile_approx("doc_id", shares, max(10_000, 20 * parts)).alias("q")).first()["q"]))
    b = _bucket_of(F.col("doc_id"), bounds)
    firsts = {r["b"]: r["low"] for r in docs.groupBy(b.alias("b")).agg(F.min("doc_id").alias("low")).collect()}
    order = sorted(firsts)
    before = {k: order[i - 1] for i, k in enumerate(order)}
    low = [firsts.get(k) for k in range(len(bounds) + 1)]
    prev = [before.get(k) for k in range(len(bounds) + 1)]
    lows, prevs = (F.from_json(F.lit(str(x).replace("None", "null")), "array<long>") for x in (low, prev))
    place = lambda bucket, ghost: F.struct(bucket.cast("long").alias("b"), F.lit(ghost).alias("ghost"))
    dealt = docs.withColumn("own", b)
    own = place(F.col("own"), 0)
    first = F.col("doc_id") == F.element_at(lows, F.col("own") + 1)
    dealt = dealt.select("doc_id", "text", "times", F.explode(F.when(first, F.array(own, place(F.element_at(prevs, F.col("own") + 1), 1))).otherwise(F.array(own))).alias("p"))
    dealt = dealt.select("doc_id", "text", "times", "p.b", "p.ghost")
    # from the end: a row's successor is the last row with another id before it in this order
    down = Window.partitionBy("b").orderBy(F.desc("ghost"), F.desc("doc_id"), F.desc("text"))
    changed = (F.lag("doc_id").over(down) != F.col("doc_id")) | (F.lag("ghost").over(down) != F.col("ghost"))
    dealt = dealt.withColumn("turn", F.when(changed, F.lag("text").over(down)))
    dealt = dealt.withColumn("next_text", F.last("turn", ignorenulls=True).over(down.rowsBetween(Window.unboundedPreceding, 0)))
    out = dealt.where("ghost = 0").select("doc_id", "text", F.coalesce("next_text", F.lit("")).alias("next_text"), "times")
    return out.withColumn("time", F.explode(F.sequence(F.lit(1).cast("long"), "times"))).drop("time", "times").unionByName(nameless)


def edited(text: Column, following: Column) -> Column:
    """The text with its last half replaced by as much of the start of the one that follows."""
    half = F.floor(F.length(text) / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - half), F.substring(following, F.lit(1), half))


def probe(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text, of its edited form, and their likeness to it and to the next document's; and the
    least id with the same canonical bytes.

    The digest is exact, so likeness is 1.0 where the canonical bytes are equal and 0.0 elsewhere.
    """
    rows = with_next(docs).withColumn("changed", edited(F.col("text"), F.col("next_text")))
    rows = rows.withColumn("form", canonical(F.col("text"))).withColumn("next_form", canonical(F.col("next_text"))).withColumn("changed_form", canonical(F.col("changed")))
    same = lambda a, b: F.when((digest(F.col(a)) == digest(F.col(b))) & (F.col(a) == F.col(b)), 1.0).otherwise(0.0)
    probed = rows.select(
        "doc_id",
        F.length("text").cast("long").alias("n_chars"),
        F.sha2(F.encode("changed", "UTF-8"), 256).alias("edited_sha256"),
        digest(F.col("form")).alias("fingerprint"),
        digest(F.col("changed_form")).alias("edited_fingerprint"),
        same("form", "changed_form").alias("near_edited"),
        same("form", "next_form").alias("near_next"),
    )
    with shuffles_deleted(docs.sparkSession):
        probed = cut(probed, "probed")
    groups = exact_groups(docs).groupBy(F.col("doc_id").alias("id"), F.col("fingerprint").alias("print")).agg(F.min("first_doc_id").alias("first_doc_id"))
    return probed.join(groups, F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("fingerprint") == F.col("print"))).drop("id", "print")
