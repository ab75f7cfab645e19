"""Near-duplicate groups by a multi-index Hamming join of MinHash signatures.

A signature has CHUNKS x LANES symbols of 16 bits, each the low bits of one MinHash. Two sets of likeness J
agree in a symbol with chance J. Signatures are split into CHUNKS chunks; if two differ in at most MAX_DISTANCE =
CHUNKS * (ERRORS + 1) - 1 symbols, some chunk holds at most ERRORS of the differences (pigeonhole), so they share
a key made of that chunk with some ERRORS lanes left out. All pairs within that signature distance become candidates. A pair at a likeness of exactly 0.8 lies beyond it with a chance of 5.2e-7, one at 0.85 with 8e-10.

Equal sets are folded first and only one representative of each takes part. Buckets never emit all their
pairs: first every member is confirmed against its bucket's least representative, then members outside a bucket's largest
group against one or two others of that group, and links become groups; then, where a bucket still holds several groups, the members outside its largest group are compared with the others. There,
parity bitmaps of the full sets bound their difference from below, and pairs that can't reach the likeness are never
made: members of a large group of loose copies are ruled out without losing a link.
Links are confirmed on the full shingle sets, computed from the texts of candidates alone.

Nulls: a null text has the empty set. A null doc_id takes part in no link and has a null component. Repeated
rows (equal ids, texts or both) are kept one by one and share a component with their likes. Rows that share an id
are one document: it is linked by any of its texts, and all its rows have one component. An empty table gives an
empty result. Texts of any length are read whole, in blocks of memory bounded but for one longest text. Other columns
are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rr.llm.words import batches, fold, give_back, mix, shingle_sets, small_batches
from rr.operators.components import star_components
from rr.plans.lineage import cut, release

CHUNKS, LANES, ERRORS = 14, 4, 1
MAX_DISTANCE = CHUNKS * (ERRORS + 1) - 1
MAX_SENT = 500_000  # ids that may be broadcast; beyond, texts are shuffled to them
PIVOTS = 2
SIGNATURE = [f"s{i}" for i in range(CHUNKS)]
_U = np.uint64


def _signatures(sets: np.ndarray, offsets: np.ndarray, longs: int = CHUNKS, lanes: int = LANES, first: int = 0) -> list[np.ndarray]:
    """``longs`` words of ``lanes`` packed symbols for every text; zero for an empty set."""
    full = np.flatnonzero(np.diff(offsets))
    bits = 64 // lanes
    out = []
    for c in range(longs):
        packed = np.zeros(len(offsets) - 1, _U)
        for lane in range(lanes):
            j = first + c * lanes + lane
            if len(full):
                step = _U((0xD6E8FEB86659FD93 * (2 * j + 1) | 1) & (2**64 - 1))
                least = np.minimum.reduceat((sets ^ mix(np.array([j], _U), 77)) * step, offsets[full])
                packed[full] |= (mix(least, j) & _U((1 << bits) - 1)) << _U(bits * lane)
        out.append(packed)
    return out


def _digests(sets: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Two 64-bit sums over every text's set that make up its digest."""
    out = []
    for salt in (1, 2):
        total = np.concatenate([np.zeros(1, _U), np.cumsum(mix(sets, salt), dtype=_U)])
        out.append((total[offsets[1:]] - total[offsets[:-1]]).view(np.int64))
    return out


def _sketch(shingle: int):
    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in source:
            for a, b in batches(batch.column(1)):
                part = batch.slice(a, b - a)
                sets, offsets = shingle_sets([fold(t) for t in part.column(1).to_pylist()], shingle)
                arrays = [part.column(0), np.diff(offsets), *_digests(sets, offsets), *(s.view(np.int64) for s in _signatures(sets, offsets))]
                yield pa.RecordBatch.from_arrays([pa.array(x) if isinstance(x, np.ndarray) else x for x in arrays], ["doc_id", "n_shingles", "d1", "d2", *SIGNATURE])
        give_back()

    return run


def sketches(docs: DataFrame, shingle: int) -> DataFrame:
    """doc_id, set size, a 128-bit digest of the set, and the signature of every row."""
    schema = "doc_id long, n_shingles long, d1 long, d2 long, " + ", ".join(f"{s} long" for s in SIGNATURE)
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(_sketch(shingle), schema)


def _confirm(shingle: int, percent: int):
    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in source:
            for a, b in batches(batch.column(2), 1 << 20):
                part = batch.slice(a, b - a)
                left, lo = shingle_sets([fold(t) for t in part.column(2).to_pylist()], shingle)
                right, ro = shingle_sets([fold(t) for t in part.column(3).to_pylist()], shingle)
                keep = np.zeros(b - a, bool)
                for i in range(b - a):
                    x, y = left[lo[i] : lo[i + 1]], right[ro[i] : ro[i + 1]]
                    both = len(x) + len(y) - len(np.union1d(x, y))
                    keep[i] = len(x) > 0 and 100 * both >= percent * (len(x) + len(y) - both)
                yield part.select(["a", "b"]).filter(pa.array(keep))

    return run


def _long(x: int) -> Column:
    return F.lit(x - (1 << 64) if x >> 63 else x).cast("long")


def _apart(x: str, y: str, s: str, bits: int) -> Column:
    """In how many symbols of so many bits one word of two signatures (structs x and y) differs."""
    d, width = F.col(f"{x}.{s}").bitwiseXOR(F.col(f"{y}.{s}")), bits
    while width > 1:  # fold every symbol onto its lowest bit
        width //= 2
        mask = sum(((1 << width) - 1) << at for at in range(0, 64, bits))
        d = d.bitwiseOR(F.shiftrightunsigned(d, width)).bitwiseAND(_long(mask))
    return F.bit_count(d)


def _differing(x: str, y: str, names: list[str], bits: int) -> Column:
    """In how many symbols of so many bits two signatures differ."""
    total = _apart(x, y, names[0], bits)
    for s in names[1:]:
        total = total + _apart(x, y, s, bits)
    return total


def _sizes_fit(x: str, y: str, percent: int) -> Column:
    return 100 * F.least(x, y) >= percent * F.greatest(x, y)


def _keys(reps: DataFrame) -> DataFrame:
    """One row for each representative, chunk and left-out lane: key, rep."""
    keys = []
    for c, s in enumerate(SIGNATURE):
        for lane in range(LANES):
            low = F.col(s).bitwiseAND(F.lit((1 << 16 * lane) - 1)) if lane else F.lit(0).cast("long")
            high = F.shiftleft(F.shiftrightunsigned(s, 16 * (lane + 1)), 16 * lane) if lane < LANES - 1 else F.lit(0).cast("long")
            keys.append(low.bitwiseOR(high).bitwiseOR(F.lit((c * LANES + lane) << 48)))
    return reps.select("rep", F.explode(F.array(*keys)).alias("key"))


def sent(df: DataFrame) -> DataFrame:
    """``df``, to be broadcast if it has few rows."""
    return F.broadcast(df) if df.limit(MAX_SENT + 1).count() <= MAX_SENT else df


def _same_set(shingle: int):
    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows (rep, text, d1, d2) whose text has the set of that digest."""
        for batch in source:
            for a, b in batches(batch.column(1)):
                part = batch.slice(a, b - a)
                sets, offsets = shingle_sets([fold(t) for t in part.column(1).to_pylist()], shingle)
                d1, d2 = _digests(sets, offsets)
                keep = (d1 == part.column(2).to_numpy()) & (d2 == part.column(3).to_numpy())
                yield part.select(["rep", "text"]).filter(pa.array(keep))

    return run


def _texts(docs: DataFrame, wanted: DataFrame, reps: DataFrame, shingle: int, ambiguous: bool) -> DataFrame:
    """rep, text of the wanted representatives, one row each, found by the least id that has their set.

    Ids are sent to the texts where they are few. Where ids have several texts, the one with the set is taken.
    """
    homes = sent(cut(wanted.join(reps.select("rep", "home", "d1", "d2"), "rep"), "homes"))
    texts = docs.select(F.col("doc_id").cast("long").alias("home"), F.col("text").cast("string").alias("text"))
    found = texts.join(homes, "home").select("rep", "text", "d1", "d2")
    if ambiguous:
        found = found.mapInArrow(_same_set(shingle), "rep long, text string")
    # written, so that a representative met by many others can be split by the joins that follow
    return cut(found.groupBy("rep").agg(F.max("text").alias("text")), "texts")


def _links(pairs: DataFrame, texts: DataFrame, shingle: int, percent: int) -> DataFrame:
    """Those of pairs (a, b) whose full sets reach the likeness."""
    both = pairs.join(texts.select(F.col("rep").alias("a"), F.col("text").alias("ta")), "a")
    both = both.join(texts.select(F.col("rep").alias("b"), F.col("text").alias("tb")), "b")
    return cut(both.select("a", "b", "ta", "tb").mapInArrow(_confirm(shingle, percent), "a long, b long"), "links")


PARITY = [f"p{i}" for i in range(16)]  # 1024 bits


def _parities(shingle: int):
    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in source:
            for a, b in batches(batch.column(1)):
                part = batch.slice(a, b - a)
                sets, offsets = shingle_sets([fold(t) for t in part.column(1).to_pylist()], shingle)
                place = (mix(sets, 5) & _U(1023)).astype(np.int64)
                rows = []
                for i in range(b - a):
                    odd = (np.bincount(place[offsets[i] : offsets[i + 1]], minlength=1024) & 1).astype(np.uint8)
                    rows.append(np.packbits(odd, bitorder="little").view("<i8"))
                cols = [pa.array(c) for c in np.stack(rows).T.copy()]
                yield pa.RecordBatch.from_arrays([part.column(0), *cols], ["rep", *PARITY])

    return run


def _may_reach(percent: int) -> Column:
    """Whether the parity bitmaps x.* and y.* of sets of na and nb shingles leave the likeness possible.

    A bit tells whether an odd number of a set's shingles fall on it, so the bits in which two bitmaps differ are at
    most the shingles in which the sets differ; and these are at most a fixed share of na + nb where sets are alike.
    """
    apart = None
    for p in PARITY:
        one = F.bit_count(F.col(f"x.{p}").bitwiseXOR(F.col(f"y.{p}")))
        apart = one if apart is None else apart + one
    return (100 + percent) * apart <= (100 - percent) * (F.col("na") + F.col("nb"))


def _tied(groups: DataFrame, links: DataFrame) -> DataFrame:
    """Groups (rep, g) after further links; a rep without a group is one of its own."""
    of = lambda end: groups.select(F.col("rep").alias(end), F.col("g").alias(f"g{end}"))
    ties = links.join(of("a"), "a", "left").join(of("b"), "b", "left").select(F.coalesce("ga", "a").alias("ga"), F.coalesce("gb", "b").alias("gb"))
    late = star_components(ties, "ga", "gb").select(F.col("id").alias("g"), F.col("component").alias("root"))
    ends = links.select(F.explode(F.array("a", "b")).alias("rep")).distinct().join(groups, "rep", "left_anti").select("rep", F.col("rep").alias("g"))
    return cut(groups.union(ends).join(late, "g", "left").select("rep", F.coalesce("root", "g").alias("g")), "groups")


def _mixed(shared: DataFrame, groups: DataFrame) -> DataFrame:
    """key, rep, g of the buckets whose members are not all of one group."""
    tagged = shared.join(groups, "rep", "left").select("key", "rep", F.coalesce("g", "rep").alias("g"))
    mixed = tagged.groupBy("key").agg(F.min("g").alias("lo"), F.max("g").alias("hi")).where("lo <> hi").select("key")
    return tagged.join(mixed, "key")


def _ids_of_several_sets(every: DataFrame) -> DataFrame:
    """doc_ids whose rows have more than one set."""
    one = F.struct("d1", "d2", "n_shingles")
    kinds = every.where("doc_id is not null").groupBy("doc_id").agg(F.min(one).alias("lo"), F.max(one).alias("hi"))
    return cut(kinds.where("lo <> hi").select("doc_id"), "several")


def near_duplicates(docs: DataFrame, shingle: int = 5, percent: int = 80, max_distance: int = MAX_DISTANCE) -> DataFrame:
    """doc_id, n_shingles, component_id and kept (the group's least id) for every row of ``docs``.

    ``max_distance`` bounds the symbols in which candidates' signatures may differ, out of CHUNKS * LANES; the default
    is all that the chunks guarantee.
    """
    if max_distance > MAX_DISTANCE:
        raise ValueError("the chunks don't guarantee so great a distance")
    small_batches(docs.sparkSession)
    docs = docs.select("doc_id", "text")
    every = cut(sketches(docs, shingle), "sketches")
    several = _ids_of_several_sets(every)
    ambiguous = several.limit(1).count() > 0
    usable = every.where("n_shingles > 0 and doc_id is not null")
    reps = usable.groupBy("d1", "d2", "n_shingles").agg(F.min("doc_id").alias("home"), *(F.first(s).alias(s) for s in SIGNATURE))
    # the least id names a set, but where ids have several; then sets are numbered, once, as they are written
    reps = cut(reps.withColumn("rep", F.monotonically_increasing_id() if ambiguous else F.col("home")), "reps")
    sized = reps.select("rep", "n_shingles", F.struct(*SIGNATURE).alias("sig"))

    keys = _keys(reps)
    buckets = keys.groupBy("key").agg(F.min("rep").alias("low"), F.count("*").alias("n")).where("n > 1")
    shared = cut(keys.join(buckets, "key").select("key", "rep", "low"), "buckets")  # rows of buckets with company

    def close(pairs: DataFrame) -> DataFrame:
        near = pairs.join(sized.select(F.col("rep").alias("a"), F.col("sig").alias("x"), F.col("n_shingles").alias("na")), "a")
        near = near.join(sized.select(F.col("rep").alias("b"), F.col("sig").alias("y"), F.col("n_shingles").alias("nb")), "b")
        return near.where(_sizes_fit("na", "nb", percent)).where(_differing("x", "y", SIGNATURE, 16) <= max_distance).select("a", "b")

    pairs = cut(close(shared.where("rep <> low").select(F.col("low").alias("a"), F.col("rep").alias("b")).distinct()), "pairs")
    texts = _texts(docs, pairs.select(F.explode(F.array("a", "b")).alias("rep")).distinct(), reps, shingle, ambiguous)
    first = _links(pairs, texts, shingle, percent)
    release(texts, pairs)
    if ambiguous:  # texts of one id belong together
        own = usable.join(sent(several), "doc_id", "left_semi").join(reps.select("d1", "d2", "n_shingles", "rep"), ["d1", "d2", "n_shingles"]).select("doc_id", "rep")
        first = first.union(own.join(own.groupBy("doc_id").agg(F.min("rep").alias("a")), "doc_id").where("a <> rep").select("a", F.col("rep").alias("b")))
    groups = cut(star_components(first, "a", "b").select(F.col("id").alias("rep"), F.col("component").alias("g")), "groups")

    # a copy may be far from the least of its bucket and near to others: members outside a bucket's largest group meet
    # one more of that group, drawn anew in each round
    for turn in range(PIVOTS):
        tagged = _mixed(shared, groups)
        sizes = tagged.groupBy("key", "g").agg(F.count("*").alias("k"), F.min_by("rep", F.xxhash64("rep", F.lit(turn))).alias("pivot"))
        top = sizes.groupBy("key").agg(F.max_by(F.struct("g", "pivot"), F.struct("k", "g")).alias("top")).select("key", "top.*").withColumnRenamed("g", "top")
        met = tagged.join(top, "key").where("g <> top").select(F.col("pivot").alias("a"), F.col("rep").alias("b")).distinct()
        pairs = cut(close(met), "pairs")
        texts = _texts(docs, pairs.select(F.explode(F.array("a", "b")).alias("rep")).distinct(), reps, shingle, ambiguous)
        links = _links(pairs, texts, shingle, percent)
        release(texts, pairs)
        groups = _tied(groups, links)

    # buckets that still hold several groups: members outside the largest against all of other groups
    tagged = cut(_mixed(shared, groups), "open")
    texts = _texts(docs, tagged.select("rep").distinct(), reps, shingle, ambiguous)
    bits = texts.select("rep", "text").mapInArrow(_parities(shingle), "rep long, " + ", ".join(f"{p} long" for p in PARITY))
    full = cut(sized.select("rep", F.col("n_shingles").alias("n")).join(bits, "rep").select("rep", "n", F.struct(*PARITY).alias("bits")), "bits")
    sizes = tagged.groupBy("key", "g").agg(F.count("*").alias("k"))
    top = sizes.groupBy("key").agg(F.max_by("g", F.struct("k", "g")).alias("top"))
    whole = tagged.join(top, "key").join(full, "rep")
    minor = whole.where("g <> top").select("key", F.col("rep").alias("a"), F.col("g").alias("ga"), F.col("n").alias("na"), F.col("bits").alias("x"))
    rest = whole.select("key", F.col("rep").alias("b"), F.col("g").alias("gb"), "top", F.col("n").alias("nb"), F.col("bits").alias("y"))
    # a pair is made only if nothing rules it out
    plausible = F.expr("ga <> gb and (gb = top or a < b)") & _sizes_fit("na", "nb", percent) & _may_reach(percent)
    cross = minor.join(rest, (minor["key"] == rest["key"]) & plausible).select("a", "b").distinct()
    # least ids were compared with all of their bucket before
    cross = cut(cross.join(shared.select(F.col("low").alias("a"), F.col("rep").alias("b")).distinct(), ["a", "b"], "left_anti"), "cross")
    groups = _tied(groups, _links(cross, texts, shingle, percent))
    release(shared, tagged, texts, full, cross)

    least = groups.join(reps.select("rep", "home"), "rep").groupBy("g").agg(F.min("home").alias("c"))
    named = reps.select("d1", "d2", "n_shingles", "rep", "home").join(groups.join(least, "g").select("rep", "c"), "rep", "left")
    out = every.select("doc_id", "n_shingles", "d1", "d2").join(named.select("d1", "d2", "n_shingles", F.coalesce("c", "home").alias("c")), ["d1", "d2", "n_shingles"], "left")
    out = out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("c", "doc_id")).alias("component_id"))
    if ambiguous:
        out = cut(out, "rows")
        whole_id = out.join(sent(several), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("component_id").alias("least"))
        out = out.join(sent(whole_id), "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("least", "component_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
