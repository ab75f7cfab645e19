"""Graphs on the given tables. Each builder returns canonical edges; ``graph`` makes a Graph of a named one."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rr.plans.graph import Graph, canonical, dedupe
from rr.sources.tables import table

# Kinds in composite ids: key * 16 + kind.
CUSTOMER, SUPPLIER, PART, ORDER, NATION, REGION, ROOT, EVENT = range(1, 9)


def _id(key: Column | str, kind: int) -> Column:
    return F.col(key).cast("long") * 16 + kind if isinstance(key, str) else key.cast("long") * 16 + kind


def word_id(word: Column) -> Column:
    """The first 15 hex digits of the word's md5."""
    return F.conv(F.substring(F.md5(word), 1, 15), 16, 10).cast("long")


def _edge(src, dst, w=None) -> list[Column]:
    return [src.alias("src"), dst.alias("dst"), (F.lit(1.0) if w is None else w.cast("double")).alias("w")]


def basket(spark: SparkSession, d: str, fold: str = "min") -> DataFrame:
    """Part to the next part of the same order; regular and dense."""
    line = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity")
    step = line.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst"), F.col("l_quantity").alias("w"))
    return dedupe(canonical(step), fold)


def supply(spark: SparkSession, d: str, fold: str = "min") -> DataFrame:
    """Customer to part, part to supplier and customer to supplier, by line items."""
    line = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    sold = line.join(table(spark, d, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    c, p, s, q = _id("o_custkey", CUSTOMER), _id("l_partkey", PART), _id("l_suppkey", SUPPLIER), F.col("l_quantity")
    legs = F.array(*(F.struct(*_edge(a, b, q)) for a, b in ((c, p), (p, s), (c, s))))
    return dedupe(canonical(sold.select(F.explode(legs).alias("e")).select("e.*")), fold)


def supply_loop(spark: SparkSession, d: str, fold: str = "min") -> DataFrame:
    """``supply`` closed by supplier to nation to customer, which is linear in both."""
    s = table(spark, d, "supplier").select(*_edge(_id("s_suppkey", SUPPLIER), _id("s_nationkey", NATION)))
    c = table(spark, d, "customer").select(*_edge(_id("c_nationkey", NATION), _id("c_custkey", CUSTOMER)))
    return dedupe(canonical(supply(spark, d, fold).unionByName(s).unionByName(c)), fold)


def trade_loop(spark: SparkSession, d: str, fold: str = "min") -> DataFrame:
    """Supplier to order to customer to nation to supplier."""
    line = table(spark, d, "lineitem").select(*_edge(_id("l_suppkey", SUPPLIER), _id("l_orderkey", ORDER), F.col("l_quantity")))
    o = table(spark, d, "orders").select(*_edge(_id("o_orderkey", ORDER), _id("o_custkey", CUSTOMER)))
    c = table(spark, d, "customer").select(*_edge(_id("c_custkey", CUSTOMER), _id("c_nationkey", NATION)))
    s = table(spark, d, "supplier").select(*_edge(_id("s_nationkey", NATION), _id("s_suppkey", SUPPLIER)))
    return dedupe(canonical(line.unionByName(o).unionByName(c).unionByName(s)), fold)


def _word_pairs(spark: SparkSession, d: str) -> DataFrame:
    """a, b, the ids of a word and the one after it in a document (lower case, split at non-letters).

    Words are hashed where they are read, once each, so that only ids are shuffled.
    """
    words = F.array_remove(F.split(F.lower("text"), r"[^\p{L}]+"), "")
    docs = table(spark, d, "documents").select(F.transform(words, word_id).alias("t")).where(F.size("t") > 1)
    pairs = F.arrays_zip(F.slice("t", F.lit(1), F.size("t") - 1).alias("a"), F.slice("t", F.lit(2), F.size("t") - 1).alias("b"))
    return docs.select(F.explode(pairs).alias("p")).select("p.a", "p.b")


def word_adjacency(spark: SparkSession, d: str, weighted: bool = True) -> DataFrame:
    """Word to following word; heavy-tailed, the stand-in for social and web graphs. Ids are 60 bits of a hash: among
    10**9 words some would share one."""
    n = _word_pairs(spark, d).where("a <> b").groupBy("a", "b").agg(F.count("*").alias("n"))
    w = 1 + F.floor(F.lit(100) / F.col("n")) if weighted else F.lit(1)
    return canonical(n.select(F.col("a").alias("src"), F.col("b").alias("dst"), w.alias("w")))


SCALE = 1000  # embeddings are compared as whole numbers of thousandths
BLOCK_VECTORS = 4096


def _whole(batch) -> tuple:
    """Ids and whole-number vectors of an Arrow batch of (vec_id, embedding) without null vectors."""
    import numpy as np

    ids = batch.column(0).to_numpy()
    flat = batch.column(1).flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return ids, np.floor(flat * SCALE).reshape(len(ids), -1) if len(ids) else np.zeros((0, 0))


def near_vectors(spark: SparkSession, d: str, k: int = 8) -> DataFrame:
    """Vector to its k nearest by whole-number squared distance, ties by id; exact, for any number of vectors.

    Vectors are dealt into blocks; every pair of blocks is one small task that multiplies matrices and keeps the k best
    of each row, and the blocks' best are merged by a grouped aggregate. Work is quadratic, but no row of it
    is ever laid out: a task emits k rows a vector, and memory is two blocks.
    """
    import numpy as np
    import pyarrow as pa

    v = table(spark, d, "embeddings").where("vec_id is not null and embedding is not null").select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<float>").alias("embedding"))
    n = v.count()
    blocks = max(1, -(-n // BLOCK_VECTORS))
    dealt = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)))
    every = F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))
    # block i meets block j in task (i, j), as rows on the left and as candidates on the right
    left = dealt.select(F.col("block").alias("i"), F.explode(every).alias("j"), "vec_id", "embedding")
    right = dealt.select(F.explode(every).alias("i"), F.col("block").alias("j"), "vec_id", "embedding")

    def best(a: pa.Table, b: pa.Table) -> pa.Table:
        out = []
        pick = lambda t: t.select(["vec_id", "embedding"]).combine_chunks().to_batches()
        if a.num_rows and b.num_rows:
            (ai, ax), (bi, bx) = _whole(pick(a)[0]), _whole(pick(b)[0])
            order = np.argsort(bi, kind="stable")
            bi, bx = bi[order], bx[order]
            for at in range(0, len(ai), 1024):
                x = ax[at : at + 1024]
                # whole numbers well under 2**53, so that sums in doubles are exact
                dist = (x * x).sum(1)[:, None] - 2 * x @ bx.T + (bx * bx).sum(1)[None, :]
                dist[ai[at : at + 1024, None] == bi[None, :]] = np.inf
                near = np.argsort(dist, 1, kind="stable")[:, :k]  # ties by id, as candidates ascend
                rows = np.repeat(np.arange(len(x)), near.shape[1])
                cols = near.ravel()
                keep = np.isfinite(dist[rows, cols])
                out.append(pa.table([ai[at + rows[keep]], bi[cols[keep]], dist[rows[keep], cols[keep]]], ["src", "dst", "w"]))
        return pa.concat_tables(out) if out else pa.table([pa.array([], pa.int64())] * 2 + [pa.array([], pa.float64())], ["src", "dst", "w"])

    near = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInArrow(best, "src long, dst long, w double")
    ranked = near.withColumn("n", F.row_number().over(Window.partitionBy("src").orderBy("w", "dst"))).where(F.col("n") <= k)
    return canonical(ranked)


def event_chain(spark: SparkSession, d: str) -> DataFrame:
    """Event to the next event of the same user; pure chains."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "value")
    nxt = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return canonical(e.select(F.col("event_id").alias("src"), nxt.alias("dst"), F.greatest(F.lit(1.0), F.round(F.col("value") * 100)).alias("w")))


def user_relay(spark: SparkSession, d: str, fold: str = "min") -> DataFrame:
    """User to the user of the next event of all; dense and small. Minutes are windows of their own, joined at their ends:
    the table of minutes grows with time, not with events."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "value", F.date_trunc("minute", "ts").alias("minute"))
    w = F.greatest(F.lit(1.0), F.round(F.col("value") * 100))
    inside = Window.partitionBy("minute").orderBy("ts", "event_id")
    own = e.select("minute", "user_id", "ts", "event_id", w.alias("w"), F.lead("user_id").over(inside).alias("next_user"))
    first = e.groupBy("minute").agg(F.min(F.struct("ts", "event_id", "user_id")).alias("f"))
    first = first.select("minute", F.lead("f.user_id").over(Window.orderBy("minute")).alias("opens_next"))
    full = own.join(first, "minute").select(F.col("user_id").alias("src"), F.coalesce("next_user", "opens_next").alias("dst"), "w")
    return dedupe(canonical(full), fold)


def page_links(spark: SparkSession, d: str) -> DataFrame:
    """Page address to the addresses it links to, host-relative targets resolved."""
    p = table(spark, d, "pages")
    url = F.regexp_replace(F.lower("url"), r"[?#].*$", "")
    host = F.regexp_extract(url, r"^([a-z]+://[^/]+)", 1)
    hrefs = F.regexp_extract_all("html", F.lit(r'href="(/[^"#?]*)'), F.lit(1))
    links = p.select(url.alias("u"), host.alias("h"), F.explode(hrefs).alias("t"))
    return dedupe(canonical(links.select(*_edge(word_id(F.col("u")), word_id(F.concat("h", F.lower("t")))))))


def nation_flow(spark: SparkSession, d: str) -> DataFrame:
    """Customer nation to supplier nation by summed quantity."""
    line = table(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    o = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    c, s = table(spark, d, "customer").select("c_custkey", "c_nationkey"), table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    flow = line.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return dedupe(canonical(flow.select(*_edge(F.col("c_nationkey"), F.col("s_nationkey"), F.col("l_quantity")))), "sum")


def doc_copies(spark: SparkSession, d: str) -> DataFrame:
    """Documents that share a line of 40 characters or more, both arcs.

    Each line's documents are tied to the least of them, so a common line gives as many arcs as it has documents.
    """
    lines = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= 40).select("doc_id", F.md5("line").alias("line")).distinct()
    least = lines.groupBy("line").agg(F.min("doc_id").alias("low"), F.count("*").alias("n")).where("n > 1").select("line", "low")
    ties = lines.join(least, "line").where("doc_id <> low")
    both = F.array(F.struct(*_edge(F.col("low"), F.col("doc_id"))), F.struct(*_edge(F.col("doc_id"), F.col("low"))))
    return dedupe(canonical(ties.select(F.explode(both).alias("e")).select("e.*")))


def dialogue(spark: SparkSession, d: str) -> DataFrame:
    """Turn to the next turn of a conversation; id = conversation * 1024 + turn."""
    c = table(spark, d, "conversations").select("conv_id", "turn").distinct()
    nxt = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    key = lambda t: F.col("conv_id").cast("long") * 1024 + t
    return canonical(c.select(key(F.col("turn")).alias("src"), key(nxt).alias("dst")))


LEAK_WORDS = 8


def _lower_words(text: str) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), r"[^\p{L}\p{N}]+"), "")


def _runs(words: Column) -> Column:
    """Hashes of all runs of LEAK_WORDS words, or of all words if there are fewer."""
    n = F.greatest(F.size(words) - LEAK_WORDS + 1, F.least(F.size(words), F.lit(1)))
    at = F.when(n > 0, F.sequence(F.lit(1), n)).otherwise(F.array().cast("array<int>"))
    return F.array_distinct(F.transform(at, lambda i: F.md5(F.array_join(F.slice(words, i, LEAK_WORDS), " "))))


def leak(spark: SparkSession, d: str) -> DataFrame:
    """Benchmark item to a document that shares a run of 8 words with it, anywhere in either; a text of fewer words is
    one run.

    Runs of the whole items and of the whole documents are matched by hash; the weight is how many runs they share.
    """
    item = table(spark, d, "benchmark").select(_id("item_id", 9).alias("src"), _lower_words("text").alias("t")).select("src", F.explode(_runs(F.col("t"))).alias("run")).distinct()
    docs = table(spark, d, "documents").select(_id("doc_id", 10).alias("dst"), _lower_words("text").alias("t"))
    hits = docs.select("dst", F.explode(_runs(F.col("t"))).alias("run")).join(item, "run")
    return canonical(hits.groupBy("src", "dst").agg(F.count("*").cast("double").alias("w")))


def region_tree(spark: SparkSession, d: str) -> DataFrame:
    """Region to nation to customers and suppliers."""
    n = table(spark, d, "nation").select(*_edge(_id("n_regionkey", REGION), _id("n_nationkey", NATION)))
    c = table(spark, d, "customer").select(*_edge(_id("c_nationkey", NATION), _id("c_custkey", CUSTOMER)))
    s = table(spark, d, "supplier").select(*_edge(_id("s_nationkey", NATION), _id("s_suppkey", SUPPLIER)))
    return canonical(n.unionByName(c).unionByName(s))


def labelled_docs(spark: SparkSession, d: str) -> Graph:
    """``doc_copies`` between documents with a label, their label as vertex attributes."""
    lab = table(spark, d, "labels").select(F.col("doc_id").alias("id"), "quality", "toxic")
    e = doc_copies(spark, d)
    e = e.join(lab.select(F.col("id").alias("src")), "src", "left_semi").join(lab.select(F.col("id").alias("dst")), "dst", "left_semi")
    return Graph(lab.dropDuplicates(["id"]), e.select("src", "dst", "w"))


BUILDERS = {f.__name__: f for f in (basket, supply, supply_loop, trade_loop, word_adjacency, near_vectors, event_chain, user_relay, page_links, nation_flow, doc_copies, dialogue, leak, region_tree)}


def graph(spark: SparkSession, d: str, name: str, **options) -> Graph:
    """A named graph over the tables in folder ``d``, persisted."""
    return Graph.of(BUILDERS[name](spark, d, **options), fold=None).persist()
