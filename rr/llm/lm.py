"""Language-model scoring with a weighted backoff automaton.

Every word is a symbol; so are the end of a text, and its begin as context only. The automaton's arcs are all
n-grams of up to ``order`` symbols seen at least ``LEAST`` times in training documents, a count that doesn't depend
on the corpus, so the model grows with it. An arc has its discounted relative frequency plus what the failure arc
gives: a state's failure arc leads to its longest suffix and carries the discounted mass, so that every state's
probabilities sum to one; below all is the add-0.1 unigram. :class:`Automaton` is this model in one process.

At scale no process holds the model. Texts become blocks of word numbers. Level by level, each block sends its
distinct n-grams whose two parts were kept, packed by a bucket of their context, with their training counts; a
bucket sums the counts of all blocks, drops rare n-grams, weighs the failure arcs of its contexts and answers each
block in the order asked. A block then builds the part of the automaton that its texts can reach and walks them through
it, all at once, carrying a state for each. The number of buckets follows the size of the corpus, so that neither a bucket
nor a block outgrows a task.

Nulls: a null text is empty and scores its end alone; a null doc_id is a training row. Rows that repeat are each
scored. Tokens are whole texts' words; without training rows all counts are zero. An empty table gives an empty result.
A long text is a block of its own, whole; memory is in proportion to it. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.llm.words import batches, fold, give_back, mix, small_batches, word_hashes
from rr.plans.lineage import cut, scratch_path, shuffles_deleted

END = int(mix(np.array([7], np.uint64), 9)[0])
BEGIN = mix(np.array([8], np.uint64), 9)[0]
ADD = 0.1
DISCOUNT = 0.5
#: An n-gram of two words or more is an arc if it was seen so often.
LEAST = 2
BLOCK_BYTES = 6 << 20
#: Buckets come in multiples of 256, about one for so many tokens.
BUCKET_TOKENS = 2 << 20
#: Symbols of one stretch of a walk.
SEGMENT = 128


def _tokens(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of every text followed by END, and offsets."""
    h, o = word_hashes(texts)
    return np.insert(h, o[1:], np.uint64(END)), o + np.arange(len(o))


def _find(sorted_keys: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Positions of keys in an ascending array, -1 where absent."""
    if not len(sorted_keys):
        return np.full(len(keys), -1, np.int64)
    at = np.minimum(np.searchsorted(sorted_keys, keys), len(sorted_keys) - 1)
    return np.where(sorted_keys[at] == keys, at, -1)


class Automaton:
    """States are contexts: 0 none, base[k] + i the i-th context of length k.

    For contexts of length k from 1: ``keys`` ascending (context * size + symbol) of their arcs, ``arc`` the arcs' log10
    probabilities, ``after`` the states they lead to, ``weight`` the log10 mass that a context's failure arc carries and
    ``fail`` the state where that leads. ``root`` has the symbols' probabilities without context.
    """

    def __init__(self, size: int, begin: int, root: np.ndarray):
        self.size, self.begin, self.root = size, begin, root
        self.base = [0, 1]
        self.keys: list[np.ndarray] = []
        self.arc: list[np.ndarray] = []
        self.after: list[np.ndarray] = []
        self.weight: list[np.ndarray] = []
        self.fail: list[np.ndarray] = []

    def grow(self, keys: np.ndarray, arc: np.ndarray, after: np.ndarray, weight: np.ndarray, fail: np.ndarray) -> None:
        """Add the arcs of the contexts one longer."""
        self.base.append(self.base[-1] + len(weight))
        for to, x in zip((self.keys, self.arc, self.after, self.weight, self.fail), (keys, arc, after, weight, fail)):
            to.append(x)

    @staticmethod
    def of(size: int, unigram: np.ndarray, levels: list[tuple[np.ndarray, np.ndarray]], context: np.ndarray, begin: int, discount: float = DISCOUNT) -> Automaton:
        """A whole model from counts. levels[i]: ascending keys ctx * size + symbol of the (i + 2)-grams and their counts;
        ctx is a symbol or the place of the (i + 1)-gram in the level below. context: how often each symbol goes on."""
        m = Automaton(size, begin, np.log10(unigram, where=unigram > 0, out=np.full(size, -np.inf)))
        p, total, places = unigram, context.astype(float), np.arange(size)
        suffix = np.zeros(size, np.int64)  # of each context, as its place among those one shorter
        for i, (keys, counts) in enumerate(levels):
            ctx, sym = keys // size, keys % size
            # an arc's suffix: from the suffix of its context on with the same symbol
            below = sym if i == 0 else _find(levels[i - 1][0], suffix[ctx] * size + sym)
            own = (counts - discount) / np.maximum(total[ctx], 1)
            left = 1 - np.bincount(ctx, own, len(places))
            p = own + left[ctx] * p[below]
            last = i + 1 == len(levels)
            after = m.base[i + 1] + below if last else m.base[i + 1] + len(places) + np.arange(len(keys))
            m.grow(keys, np.log10(p), after, np.log10(left), m.base[i] + suffix if i else suffix)
            total, places, suffix = counts.astype(float), np.arange(len(keys)), below
        return m

    def step(self, state: np.ndarray, symbol: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The states after a symbol each, and their log10 probabilities, failure arcs included."""
        state, cost = state.copy(), np.zeros(len(state))
        target = np.full(len(state), -1, np.int64)
        for k in range(len(self.keys), 0, -1):  # failure arcs only lead to shorter contexts
            here = np.flatnonzero((target < 0) & (state >= self.base[k]))
            ctx = state[here] - self.base[k]
            at = _find(self.keys[k - 1], ctx * self.size + symbol[here])
            hit = at >= 0
            target[here[hit]] = self.after[k - 1][at[hit]]
            cost[here[hit]] += self.arc[k - 1][at[hit]]
            on, ctx = here[~hit], ctx[~hit]
            cost[on] += self.weight[k - 1][ctx]
            state[on] = self.fail[k - 1][ctx]
        rest = target < 0
        target[rest] = 1 + symbol[rest]
        cost[rest] += self.root[symbol[rest]]
        return target, cost

    def walk(self, symbols: np.ndarray, tape: list[np.ndarray], width: int = SEGMENT) -> np.ndarray:
        """log10 probability of every symbol of many texts in a row, each opened by the begin symbol (which gets 0).

        tape[k - 1] has, for every place in the row, the arc that the context of k symbols before it has for its symbol
        (-1: none); see ``tape_of``. The row is cut into stretches that are walked together, left to right, each with its
        own state, along arcs or failure arcs. A stretch first takes the symbols before it, as many as the longest context
        has, which leaves it in the state that the whole row would.
        """
        lead, n = len(self.keys), len(symbols)
        rows = max(1, -(-n // width))

        def by_step(x: np.ndarray, blank: int) -> np.ndarray:
            padded = np.full(lead + rows * width, blank, np.int64)
            padded[lead : lead + n] = x
            return np.ascontiguousarray(np.lib.stride_tricks.as_strided(padded, (lead + width, rows), (8, 8 * width)))

        sym, arcs = by_step(symbols, self.begin), [by_step(x, -1) for x in tape]
        filled = lambda x, kind: x if len(x) else np.zeros(1, kind)
        tables = [tuple(filled(x, kind) for x, kind in zip(t, (float, np.int64, float, np.int64))) for t in zip(self.arc, self.after, self.weight, self.fail)]
        out = np.zeros((width, rows))
        state = np.zeros(rows, np.int64)
        for t in range(lead + width):
            cost, target, open_ = np.zeros(rows), 1 + sym[t], np.ones(rows, bool)
            for k in range(lead, 0, -1):  # failure arcs only lead to shorter contexts
                arc, after, weight, fail = tables[k - 1]
                here = open_ & (state >= self.base[k])
                at = arcs[k - 1][t]
                hit = here & (at >= 0)
                target = np.where(hit, after[at], target)
                cost += np.where(hit, arc[at], 0.0)
                open_ &= ~hit
                on = here & ~hit
                ctx = np.where(on, state - self.base[k], 0)
                cost += np.where(on, weight[ctx], 0.0)
                state = np.where(on, fail[ctx], state)
            opening = sym[t] == self.begin
            cost += np.where(open_ & ~opening, self.root[sym[t]], 0.0)
            state = np.where(opening, 1 + self.begin, target)
            if t >= lead:
                out[t - lead] = np.where(opening, 0.0, cost)
        return out.T.ravel()[:n]

    def tape_of(self, symbols: np.ndarray) -> list[np.ndarray]:
        """The arcs at every place of a row of texts, by the length of their context."""
        place = symbols
        out = []
        for keys in self.keys:
            known = np.concatenate([[False], (place[:-1] >= 0) & (symbols[1:] != self.begin)])
            at = np.full(len(symbols), -1, np.int64)
            here = np.flatnonzero(known)
            at[here] = _find(keys, place[here - 1] * self.size + symbols[here])
            out.append(at)
            place = at
        return out


def _pair(context: np.ndarray, symbol: np.ndarray, order: int) -> np.ndarray:
    """64-bit keys of n-grams of ``order`` symbols from their contexts' keys and last symbols."""
    return mix(mix(context, 2 * order) ^ symbol, 2 * order + 1)


def _pack(x: np.ndarray) -> bytes:
    return pa.compress(x.tobytes(), codec="zstd", asbytes=True) if len(x) else b""


def _unpack(packed: bytes, n: int, kind: type) -> np.ndarray:
    return np.frombuffer(pa.decompress(packed, int(n) * np.dtype(kind).itemsize, codec="zstd") if n else b"", kind)


def _seven(x: np.ndarray, drop_low: bool) -> bytes:
    """64-bit hashes in seven bytes each, without the lowest or the highest byte."""
    b = np.ascontiguousarray(x, "<u8").view(np.uint8).reshape(-1, 8)
    return b[:, 1:].tobytes() if drop_low else b[:, :7].tobytes()


def _from_seven(b: bytes) -> np.ndarray:
    out = np.zeros((len(b) // 7, 8), np.uint8)
    out[:, :7] = np.frombuffer(b, np.uint8).reshape(-1, 7)
    return out.view("<u8").ravel()


class _Asked:
    """What a block asks at one level: contexts by bucket, and the distinct n-grams that go on from each.

    names: keys of all possible contexts; at: the number, among them, of the context of every position that has a
    live one; arc_at, arc_keys: context numbers and keys of the n-grams at the positions where one may be kept.
    """

    def __init__(self, names: np.ndarray, at: np.ndarray, arc_at: np.ndarray, arc_keys: np.ndarray, buckets: int):
        used = np.zeros(len(names), bool)
        used[at] = True
        numbers = np.flatnonzero(used)
        home = (names[numbers] % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(home, kind="stable")
        rank = np.full(len(names), -1, np.int64)
        rank[numbers[order]] = np.arange(len(order))
        self.contexts, self.context_of, home = names[numbers[order]], rank[at], home[order]
        u, first, inverse = np.unique(arc_keys, return_index=True, return_inverse=True)
        own = rank[arc_at[first]]
        order = np.argsort(own, kind="stable")
        place = np.empty(len(u), np.int64)
        place[order] = np.arange(len(u))
        self.keys, self.of = u[order], place[inverse]
        self.runs = np.bincount(own, minlength=len(self.contexts))
        self.homes = np.unique(home)
        self.ctx_cuts = np.append(np.searchsorted(home, self.homes), len(home))
        self.arc_cuts = np.concatenate([[0], np.cumsum(self.runs)])[self.ctx_cuts]


class _Block:
    """A block's symbols, each text's begin in front, and what its n-grams were answered with, level by level."""

    def __init__(self, row: dict, given: dict[tuple[int, int], dict], order: int, buckets: int, least: int):
        self.ids, self.offsets, self.held = row["ids"], np.frombuffer(row["offsets"], np.int64), np.frombuffer(row["held"], np.bool_)
        words = np.frombuffer(row["words"], np.uint64)
        numbers = _unpack(row["tokens"], self.offsets[-1], np.int32)
        self.names = np.append(words, BEGIN)
        self.numbers = np.insert(numbers, self.offsets[:-1], len(words)).astype(np.int64)
        self.starts = self.offsets[:-1] + np.arange(len(self.ids))
        self.begin = self.numbers == len(words)
        self.given, self.order, self.buckets, self.least = given, order, buckets, least

    def levels(self) -> Iterator[tuple[int, np.ndarray, np.ndarray, _Asked, np.ndarray | None, np.ndarray | None, np.ndarray]]:
        """Level, positions with a live context, those of them with a live n-gram, what is asked, counts of the
        n-grams and mass of the contexts as answered (None and the end where the level hasn't been), and the counts
        of the level below by position."""
        names, numbers, seq = self.names, self.numbers, self.names[self.numbers]
        size = len(seq)
        below = np.zeros(size, np.int64)
        for k in range(1, self.order + 1):
            if k == 1:
                live = arcs = np.arange(size)
                asked = _Asked(names, numbers, np.arange(len(names)), names, self.buckets)
                asked.of = asked.of[numbers]
            else:
                live = np.flatnonzero(~self.begin[1:] & (below[:-1] >= self.least)) + 1
                arcs = live[below[live] >= self.least]  # an n-gram is kept only if both its parts are
                keys = _pair(names[numbers[arcs - 1]], seq[arcs], k)
                asked = _Asked(names, numbers[live - 1], numbers[arcs - 1], keys, self.buckets)
            got = [self.given.get((k, home)) for home in asked.homes.tolist()]
            if any(r is None for r in got):
                yield k, live, arcs, asked, None, None, below
                return
            n = np.concatenate([np.zeros(0, np.int64), *(_unpack(r["counts"], held, np.int64) for r, held in zip(got, np.diff(asked.arc_cuts)))])[asked.of]
            mass = None if k == 1 else np.concatenate([np.zeros(0), *(_unpack(r["mass"], held, float) for r, held in zip(got, np.diff(asked.ctx_cuts)))])[asked.context_of]
            yield k, live, arcs, asked, n, mass, below
            below = np.zeros(size, np.int64)
            below[arcs] = n
            names, numbers = asked.keys, np.zeros(size, np.int64)
            numbers[arcs] = asked.of


def _to_blocks(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """doc_id, text, held_out to blocks of texts: ids, offsets, distinct word hashes and the words' numbers."""
    for batch in source:
        for a, b in batches(batch.column(1), BLOCK_BYTES):
            tokens, offsets = _tokens([fold(t) for t in batch.column(1).slice(a, b - a).to_pylist()])
            words, numbers, often = np.unique(tokens, return_inverse=True, return_counts=True)
            order = np.argsort(-often, kind="stable")  # small numbers for frequent words pack well
            rank = np.empty(len(words), np.int32)
            rank[order] = np.arange(len(words))
            packed = _pack(rank[numbers])
            held = batch.column(2).slice(a, b - a).to_numpy(zero_copy_only=False).astype(np.bool_)
            sizes = np.diff(offsets)
            cells = [uuid.uuid4().hex, int(sizes.sum()), int(sizes[~held].sum()), batch.column(0).slice(a, b - a).to_pylist(), offsets.astype(np.int64).tobytes(), held.tobytes(), words[order].tobytes(), packed]
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(cells, (pa.string(), pa.int64(), pa.int64(), pa.list_(pa.int64()), *[pa.binary()] * 4))], ["block", "size", "known", "ids", "offsets", "held", "words", "tokens"])
    give_back()


BLOCK_SCHEMA = "block string, size long, known long, ids array<long>, offsets binary, held binary, words binary, tokens binary"
ASK_SCHEMA = "block string, bucket int, contexts binary, runs binary, keys binary, counts binary"
ANSWER_SCHEMA = "block string, bucket int, k int, kinds long, counts binary, mass binary"
SCORE_SCHEMA = "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double"


def _given(answers: pa.Table) -> dict[tuple[int, int], dict]:
    return {(r["k"], r["bucket"]): r for r in answers.to_pylist()}


def _ask(level: int, buckets: int, least: int):
    def run(blocks: pa.Table, answers: pa.Table) -> pa.Table:
        """What a block asks at a level, given the answers at all levels below; counts are of training texts."""
        row = blocks.to_pylist()[0]
        block = _Block(row, _given(answers), level, buckets, least)
        *_, (k, _, arcs, asked, _, _, _) = block.levels()
        rows = []
        if k == level:
            train = np.repeat(~block.held, np.diff(block.offsets) + 1)
            counts = np.bincount(asked.of[train[arcs]], minlength=len(asked.keys)).astype(np.int32)
            runs = asked.runs.astype(np.int32)
            for i, home in enumerate(asked.homes.tolist()):
                own, to = slice(*asked.ctx_cuts[i : i + 2]), slice(*asked.arc_cuts[i : i + 2])
                # words are their own contexts
                # the bucket tells the lowest byte of its contexts
                named = (b"", b"") if k == 1 else (_seven(asked.contexts[own], True), _pack(runs[own]))
                rows.append((row["block"], home, *named, _seven(asked.keys[to], k == 1), _pack(counts[to])))
        cells = zip(*rows) if rows else [()] * 6
        return pa.table([pa.array(x, t) for x, t in zip(cells, (pa.string(), pa.int32(), *[pa.binary()] * 4))], ["block", "bucket", "contexts", "runs", "keys", "counts"])

    return run


def _ask_first(buckets: int, least: int):
    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ask = _ask(1, buckets, least)
        for batch in source:
            for i in range(len(batch)):
                yield from ask(pa.Table.from_batches([batch.slice(i, 1)]), pa.table({})).to_batches()
        give_back()

    return run


def _answer(k: int, least: int):
    def run(asked: pa.Table) -> pa.Table:
        """Counts of a bucket's n-grams over all blocks (0: too rare), and its contexts' discounted mass."""
        rows = asked.to_pylist()
        keys = [_from_seven(r["keys"]) for r in rows]
        if k > 1:  # an n-gram is its context and 56 bits of its own
            named = [_from_seven(r["contexts"]) for r in rows]
            runs = [_unpack(r["runs"], len(x), np.int32) for r, x in zip(rows, named)]
            keys = [x ^ mix(np.repeat(c, n), 3) for x, c, n in zip(keys, named, runs)]
        u, first, inverse = np.unique(np.concatenate(keys), return_index=True, return_inverse=True)
        # exact in doubles up to 2**53
        n = np.bincount(inverse, np.concatenate([_unpack(r["counts"], len(x), np.int32) for r, x in zip(rows, keys)]), len(u)).astype(np.int64)
        kinds, masses = 0, [b""] * len(rows)
        if k == 1:
            kinds = int(np.count_nonzero(n[u != BEGIN >> np.uint64(8)]))
        else:
            n[n < least] = 0
            c, of = np.unique(np.concatenate(named), return_inverse=True)
            own = np.repeat(of, np.concatenate(runs))[first]
            mass = np.bincount(own, np.where(n > 0, n - DISCOUNT, 0.0), len(c))
            masses = [_pack(x) for x in np.split(mass[of], np.cumsum([len(x) for x in named])[:-1])]
        counts = [_pack(x) for x in np.split(n[inverse], np.cumsum([len(x) for x in keys])[:-1])]
        cells = [[r["block"] for r in rows], [r["bucket"] for r in rows], [k] * len(rows), [kinds] + [0] * (len(rows) - 1), counts, masses]
        return pa.table([pa.array(x, t) for x, t in zip(cells, (pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.binary()))], ["block", "bucket", "k", "kinds", "counts", "mass"])

    return run


def _block_automaton(block: _Block, total: int, distinct: int) -> tuple[Automaton, np.ndarray, np.ndarray, list[np.ndarray]]:
    """The part of the whole model's automaton that a block's texts can reach; the block's symbols, their counts, and the
    arcs at every place."""
    m, tape = None, []
    for k, live, arcs, asked, n, mass, _ in block.levels():
        if k == 1:
            size, sym = len(asked.keys), asked.of
            count = np.zeros(size, np.int64)
            count[sym] = n
            seen = count[sym]
            p = (count + ADD) / (total + ADD * (distinct + 1))
            m = Automaton(size, int(sym[block.starts[0]]), np.log10(p))
            place, suffix = sym, np.zeros(size, np.int64)  # of the n-gram that ends at each position; of each n-gram's suffix
            continue
        times = np.maximum(count, 1).astype(float)
        left = np.ones(len(count))
        left[place[live - 1]] = 1 - mass / times[place[live - 1]]
        at, n = arcs[n > 0], n[n > 0]
        keys, first, of = np.unique(place[at - 1] * size + sym[at], return_index=True, return_inverse=True)
        ctx, below, count_k = keys // size, place[at[first]], n[first]
        fail = suffix if k == 2 else m.base[k - 2] + suffix
        p = (count_k - DISCOUNT) / times[ctx] + left[ctx] * p[below]
        after = m.base[k - 1] + below if k == block.order else m.base[k - 1] + len(count) + np.arange(len(keys))
        m.grow(keys, np.log10(p), after, np.log10(left), fail)
        place_k = np.full(len(sym), -1, np.int64)
        place_k[at] = of
        tape.append(place_k)
        count, place, suffix = count_k, place_k, below
    return m, sym, seen, tape


def _score(order: int, buckets: int, least: int, total: int, distinct: int):
    def run(blocks: pa.Table, answers: pa.Table) -> pa.Table:
        """Walk a block's texts through the automaton of the arcs that its n-grams were answered with."""
        block = _Block(blocks.to_pylist()[0], _given(answers), order, buckets, least)
        m, sym, seen, tape = _block_automaton(block, total, distinct)
        known, base = (seen > 0) & ~block.begin, np.where(block.begin, 0.0, m.root[sym])
        sums = [np.add.reduceat(x, block.starts) for x in (known.astype(np.int64), base, m.walk(sym, tape))]
        columns = [pa.array(block.ids, pa.int64()), pa.array(block.held), pa.array(np.diff(block.offsets)), *map(pa.array, sums)]
        return pa.table(columns, ["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"])

    return run


def _cut(df: DataFrame, name: str) -> DataFrame:
    """``cut``, after which the shuffles behind the written table go, so that levels don't pile up."""
    with shuffles_deleted(df.sparkSession):
        return cut(df, name)


def _dealt(blocks: DataFrame) -> DataFrame:
    """``blocks`` as a table in buckets by block, so that they are shuffled once and not for every level."""
    spark = blocks.sparkSession
    n, name = int(spark.conf.get("spark.sql.shuffle.partitions")), f"rr_blocks_{uuid.uuid4().hex}"
    with shuffles_deleted(spark):
        blocks.repartition(n, "block").write.bucketBy(n, "block").option("path", scratch_path(spark, "blocks")).saveAsTable(name)
    return spark.table(name)


def score_texts(docs: DataFrame, held_out, order: int = 3) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every row.

    ``held_out`` is a condition on doc_id; other rows are learned from. base_score is the add-0.1 unigram sum.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    docs = docs.withColumn("held_out", F.coalesce(held_out(F.col("doc_id")), F.lit(False)))
    small_batches(docs.sparkSession, BLOCK_BYTES)
    blocks = _dealt(docs.mapInArrow(_to_blocks, BLOCK_SCHEMA))
    total, size = blocks.agg(F.coalesce(F.sum("known"), F.lit(0)), F.coalesce(F.sum("size"), F.lit(0))).first()
    buckets = 256 * max(1, -(-size // (256 * BUCKET_TOKENS)))
    least = LEAST
    asked = blocks.mapInArrow(_ask_first(buckets, least), ASK_SCHEMA)
    answers = _cut(asked.groupBy("bucket").applyInArrow(_answer(1, least), ANSWER_SCHEMA), "answers1")
    distinct = answers.agg(F.coalesce(F.sum("kinds"), F.lit(0))).first()[0]
    for k in range(2, order + 1):
        asked = blocks.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(_ask(k, buckets, least), ASK_SCHEMA)
        answers = answers.union(_cut(asked.groupBy("bucket").applyInArrow(_answer(k, least), ANSWER_SCHEMA), f"answers{k}"))
    scored = blocks.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(_score(order, buckets, least, total, distinct), SCORE_SCHEMA)
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(int(total)).cast("long").alias("train_tokens"), "base_score", "score")
