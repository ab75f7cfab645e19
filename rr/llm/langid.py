"""Language identification by word-first backoff.

A word known from training adds its log frequency in each language. An unseen word falls back to character
n-grams of its marked form ``<word>``: the longest known n-gram at each place is taken, from MAX_GRAM letters
down to one. Words are runs of letters in lower case. The score is the posterior of the best language with
each text's evidence taken as it stands, all languages equally likely beforehand.

Training is bounded by its sample, whatever the corpus: ``sample_docs`` labelled documents, dealt evenly to the
languages and within each taken by a hash of the id; what a language with few documents leaves goes to the others.
Every word and n-gram of the sample stays in the model, with its counts in all languages. Predictions cover every
row and every whole text and use the text alone.

The model is arrays alone: ascending 64-bit hashes of words and n-grams and a row of log frequencies for each, so
a worker holds a few dozen bytes an entry. Texts are read in blocks: the words of a block are hashed together, its
distinct ones looked up once, and its unseen ones backed off once.

Nulls and texts without a letter give ``und`` with score 0, as does a table without labelled rows. Null doc_ids
are predicted but never trained on. Ties go to the language that sorts first. Repeated rows are each predicted.
Other columns are carried along; ``lang_pred`` and ``score`` are replaced. Long texts are read piece by piece.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rr.llm.words import give_back, hash_spans, small_batches
from rr.plans.lineage import cut, release

MAX_GRAM = 5
BLOCK_CHARS = 1 << 18
OPEN, CLOSE = ord("<"), ord(">")
_U = np.uint64
_letters: list[np.ndarray] = []


def _is_letter() -> np.ndarray:
    """Whether each code point is a letter."""
    if not _letters:
        _letters.append(np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000))
    return _letters[0]


def _points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def _blocks(texts: list[str | None]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """Lower-case code points of some texts, starts and ends of their words, and the text of each word.

    A text longer than a block is cut where it has no letter, so it may go on in the next block.
    """
    letter = _is_letter()
    parts: list[np.ndarray] = []
    owner: list[int] = []
    size = 0

    def emit():
        a = np.concatenate([x for p in parts for x in (p, np.array([32], np.uint32))])
        turn = np.diff(letter[np.minimum(a, 0x10FFFF)].view(np.int8), prepend=np.int8(0), append=np.int8(0))
        starts, ends = np.flatnonzero(turn == 1), np.flatnonzero(turn == -1)
        begin = np.cumsum([0] + [len(p) + 1 for p in parts[:-1]])
        return a, starts, ends, np.asarray(owner)[np.searchsorted(begin, starts, "right") - 1]

    for i, text in enumerate(texts):
        if not text:
            continue
        a, at = _points(text.lower()), 0
        while at < len(a):
            end = min(len(a), at + BLOCK_CHARS)
            while end < len(a) and letter[a[end]]:
                end += 1
            if size and size + end - at > BLOCK_CHARS:
                yield emit()
                parts, owner, size = [], [], 0
            parts.append(a[at:end])
            owner.append(i)
            size += end - at
            at = end
    if parts:
        yield emit()


def _marked(a: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Code points of ``<word>`` for every word, one after the other, and offsets."""
    size = ends - starts + 2
    offsets = np.concatenate([[0], np.cumsum(size)])
    place = np.arange(offsets[-1]) - np.repeat(offsets[:-1], size)  # inside the marked word
    out = a[np.minimum(np.repeat(starts, size) + place - 1, len(a) - 1)]  # the first and last are overwritten
    out[offsets[:-1]] = OPEN
    out[offsets[1:] - 1] = CLOSE
    return out, offsets


def _grams(points: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Places in marked words at which a k-gram starts, and the k-grams' hashes."""
    room = np.repeat(offsets[1:], np.diff(offsets)) - np.arange(len(points))
    at = np.flatnonzero(room >= k)
    return at, hash_spans(points, at, at + k)


def _find(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Rows of hashes in an ascending array, -1 where absent."""
    if not len(keys):
        return np.full(len(wanted), -1, np.int64)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return np.where(keys[at] == wanted, at, -1)


def hash_of(text: str) -> int:
    """The hash under which a word or n-gram is kept."""
    a = _points(text)
    return int(hash_spans(a, np.array([0]), np.array([len(a)]))[0])


class Model:
    """Ascending hashes of words, and of n-grams by size, with log frequencies by language in rows."""

    def __init__(self, langs: list[str], word_keys: np.ndarray, word_rows: np.ndarray, gram_keys: list[np.ndarray], gram_rows: list[np.ndarray]):
        self.langs, self.word_keys, self.word_rows, self.gram_keys, self.gram_rows = langs, word_keys, word_rows, gram_keys, gram_rows

    def backoff(self, points: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Evidence of unseen marked words: the longest known n-gram at each place, at most as much as three of them."""
        n, width = len(offsets) - 1, len(self.langs)
        word = np.repeat(np.arange(n), np.diff(offsets))
        open_ = np.ones(len(points), bool)
        total, used = np.zeros((n, width)), np.zeros(n, np.int64)
        for k in range(MAX_GRAM, 0, -1):
            at, keys = _grams(points, offsets, k)
            at, keys = at[open_[at]], keys[open_[at]]
            row = _find(self.gram_keys[k], keys)
            at, row = at[row >= 0], row[row >= 0]
            open_[at] = False
            used += np.bincount(word[at], minlength=n)
            for j in range(width):
                total[:, j] += np.bincount(word[at], self.gram_rows[k][row, j], n)
        return total * np.minimum(1.0, 3.0 / np.maximum(used, 1))[:, None]

    def evidence(self, a: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Log frequencies by language of a block's distinct words, and which of them each word is."""
        keys, first, of = np.unique(hash_spans(a, starts, ends), return_index=True, return_inverse=True)
        row = _find(self.word_keys, keys)
        out = np.zeros((len(keys), len(self.langs)))
        out[row >= 0] = self.word_rows[row[row >= 0]]
        new = np.flatnonzero(row < 0)
        if len(new):
            out[new] = self.backoff(*_marked(a, starts[first[new]], ends[first[new]]))
        return out, of

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """The language and score of every text."""
        n, width = len(texts), len(self.langs)
        total, words = np.zeros((n, width)), np.zeros(n, np.int64)
        for a, starts, ends, text in _blocks(texts) if width else ():
            if not len(starts):
                continue
            rows, of = self.evidence(a, starts, ends)
            words += np.bincount(text, minlength=n)
            for j in range(width):
                total[:, j] += np.bincount(text, rows[of, j], n)
        if not width:
            return ["und"] * n, np.zeros(n)
        p = np.exp(total - total.max(1, keepdims=True)) if n else total
        best = p.argmax(1) if n else np.zeros(0, np.int64)
        score = np.where(words > 0, p.max(1) / p.sum(1), 0.0) if n else np.zeros(0)
        return [self.langs[b] if w else "und" for b, w in zip(best.tolist(), words.tolist())], score


def _counts(langs: list[str]):
    at = {x: i for i, x in enumerate(langs)}

    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows (size, key, lang, n) of the words (size 0) and n-grams of every language in a batch."""
        for batch in source:
            lang = np.array([at[x] for x in batch.column(0).to_pylist()], np.int64)
            for a, starts, ends, text in _blocks(batch.column(1).to_pylist()):
                if not len(starts):
                    continue
                # each language's distinct words once, with their counts
                pair = np.stack([lang[text].astype(_U), hash_spans(a, starts, ends)], 1)
                pair, first, n = np.unique(pair, axis=0, return_index=True, return_counts=True)
                points, offsets = _marked(a, starts[first], ends[first])
                word = np.repeat(np.arange(len(n)), np.diff(offsets))
                out = [(0, pair[:, 1], pair[:, 0], n)]
                for k in range(1, MAX_GRAM + 1):
                    place, keys = _grams(points, offsets, k)
                    both, of = np.unique(np.stack([pair[word[place], 0], keys], 1), axis=0, return_inverse=True)
                    out.append((k, both[:, 1], both[:, 0], np.bincount(of.ravel(), n[word[place]], len(both))))
                for k, keys, lg, times in out:
                    cells = [np.full(len(keys), k, np.int32), np.ascontiguousarray(keys).view(np.int64), lg.astype(np.int32), times.astype(np.int64)]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in cells], ["size", "key", "lang", "n"])
        give_back()

    return run


def _quotas(rows: dict[str, int], sample_docs: int) -> dict[str, int]:
    """Documents of each language in the sample: as even as the languages' documents allow."""
    out, left = {}, sample_docs
    for i, (lang, n) in enumerate(sorted(rows.items(), key=lambda x: (x[1], x[0]))):
        out[lang] = min(n, -(-left // (len(rows) - i)))
        left -= out[lang]
    return out


def _sample(rows: DataFrame, sizes: dict[str, int], sample_docs: int) -> DataFrame:
    if sum(sizes.values()) <= sample_docs:
        return rows
    shares = [(x, int(n / sizes[x] * (1 << 30))) for x, n in _quotas(sizes, sample_docs).items()]
    below = F.broadcast(rows.sparkSession.createDataFrame(shares, "lang string, below long"))
    return rows.join(below, "lang").where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < F.col("below")).drop("below")


def train(labelled: DataFrame, sample_docs: int = 8000) -> Model:
    """Fit on about ``sample_docs`` rows of (doc_id, text, lang); see the module's text for the bounds."""
    small_batches(labelled.sparkSession)
    rows = labelled.where("doc_id is not null and text is not null and lang is not null").select("doc_id", "text", F.col("lang").cast("string").alias("lang"))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    langs = sorted(sizes)
    none = Model([], np.zeros(0, _U), np.zeros((0, 0)), [np.zeros(0, _U)] * (MAX_GRAM + 1), [np.zeros((0, 0))] * (MAX_GRAM + 1))
    if not langs:
        return none
    counted = _sample(rows, sizes, sample_docs).select("lang", "text").mapInArrow(_counts(langs), "size int, key long, lang int, n long")
    counted = cut(counted.groupBy("size", "key", "lang").agg(F.sum("n").alias("n")), "grams")  # as much as the sample holds
    seen = np.array(sorted(r["lang"] for r in counted.where("size = 0").select("lang").distinct().collect()), np.int64)  # languages with a word
    if not len(seen):
        return none

    def table(k: int) -> tuple[np.ndarray, np.ndarray]:
        got = counted.where(F.col("size") == k).select("key", "lang", "n").toArrow()
        key, lang, n = (got.column(c).to_numpy() for c in ("key", "lang", "n"))
        keys, of = np.unique(key.view(_U), return_inverse=True)
        counts = np.zeros((len(keys), len(seen)))
        counts[of, np.searchsorted(seen, lang)] = n
        return keys, np.log((counts + 0.5) / (counts.sum(0) + 0.5 * max(1, len(keys)))).astype(np.float32)

    tables = [table(k) for k in range(MAX_GRAM + 1)]
    release(counted)
    give_back()
    return Model([langs[i] for i in seen.tolist()], *tables[0], [t[0] for t in tables], [t[1] for t in tables])


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """Every row of ``docs`` with lang_pred and score; columns of those names are replaced."""
    from pyspark.sql.types import DoubleType, StringType, StructType

    small_batches(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)
    keep = [c for c in docs.columns if c not in ("lang_pred", "score")]
    at_text = keep.index("text")

    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in source:
            for at in range(0, max(1, len(batch)), 1000):
                part = batch.slice(at, 1000)
                langs, score = sent.value.predict(part.column(at_text).to_pylist())
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(langs, pa.string()), pa.array(score, pa.float64())], [*part.schema.names, "lang_pred", "score"])
        give_back()

    rows = docs.select(*(F.col(f"`{c}`").cast("string").alias(c) if c == "text" else F.col(f"`{c}`") for c in keep))
    return rows.mapInArrow(run, StructType(list(rows.schema.fields)).add("lang_pred", StringType()).add("score", DoubleType()))


def held_out(doc_id: Column, folds: int, fold: int) -> Column:
    """Whether crc32 of the id's decimal digits leaves ``fold``; null ids are never held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds == fold, F.lit(False))
