"""Exact encoding and decoding with a sentencepiece BPE vocabulary, linear in the text.

The last token of every prefix's encoding is unique. It is found left to right: an automaton gives all pieces
that end at a position, and the one whose start is reached by a token that may stand before it (a pair that the
merges leave as it is) is the last token there. Ids are then read off backwards. Whether a pair stands is
decided by merging the two pieces' characters once and kept in a table.

No piece holds a space mark after another character, nor a character outside the alphabet, so a text falls
into stretches that are encoded alone; frequent stretches are kept in a bounded table. Characters outside the
alphabet become byte pieces. The vocabulary has a fixed size; it is read on the driver and broadcast.

Null texts are taken as empty; a null key is carried along. Texts of any length take memory in proportion. Repeated rows
are each encoded. An empty table gives an empty result. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rr.llm.words import give_back, small_batches

MARK = "▁"
TABLE = 400_000
NORMAL, UNKNOWN, CONTROL, USER, BYTE, UNUSED = 1, 2, 3, 4, 6, 5


@lru_cache(maxsize=4)
def load(path: str) -> tuple:
    """(pieces, scores, types, begin, end, add_prefix, digest) of a model file."""
    import sentencepiece
    from sentencepiece import sentencepiece_model_pb2 as pb

    with open(path, "rb") as f:
        raw = f.read()
    proto = pb.ModelProto()
    proto.ParseFromString(raw)
    spec = proto.normalizer_spec
    if proto.trainer_spec.model_type != 2 or spec.precompiled_charsmap or spec.remove_extra_whitespaces:
        raise ValueError("only BPE models with the identity normaliser are supported")
    if not proto.trainer_spec.byte_fallback or any(p.type in (USER, UNUSED) for p in proto.pieces):
        raise ValueError("the model needs byte fallback and no user-defined or unused pieces")
    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    kept = [(p.piece, p.score, p.type) for p in proto.pieces]
    return [x[0] for x in kept], [x[1] for x in kept], [x[2] for x in kept], sp.bos_id(), sp.eos_id(), bool(spec.add_dummy_prefix), hashlib.sha256(raw).hexdigest()


class PieceTable(dict):
    """Maps a stretch of text to its ids, as little-endian 32-bit bytes; unseen stretches are worked out."""

    def __init__(self, vocabulary: tuple):
        import ahocorasick

        pieces, scores, types, self.begin, self.end, self.add_prefix, _ = vocabulary
        self.pieces = pieces
        self.ids = {p: i for i, (p, t) in enumerate(zip(pieces, types)) if t == NORMAL}
        self.score = {p: scores[i] for p, i in self.ids.items()}
        self.bytes = {int(p[3:5], 16): i for i, (p, t) in enumerate(zip(pieces, types)) if t == BYTE}
        self.alphabet = set("".join(self.ids))
        self.automaton = ahocorasick.Automaton()
        for p, i in self.ids.items():
            if self.merged(p) == [p]:
                self.automaton.add_word(p, (i, len(p)))
        self.automaton.make_automaton()
        self.stands: dict[int, bool] = {}
        glued = any(MARK in p.lstrip(MARK) for p in self.ids)
        self.stretches = re.compile(r"\n|[^\n]+" if glued else f"\n|{MARK}*[^{MARK}\n]+|{MARK}+").findall
        if "\n" in self.alphabet:
            self.stretches = re.compile(r"(?s).+" if glued else f"(?s){MARK}*[^{MARK}]+|{MARK}+").findall
        self.surface = [p.replace(MARK, " ").encode() if t == NORMAL else bytes([int(p[3:5], 16)]) if t == BYTE else b"" for p, t in zip(pieces, types)]
        self.raw = [t == BYTE for t in types]
        for i, t in enumerate(types):
            if t == UNKNOWN:
                self.surface[i] = " ⁇ ".encode()

    def merged(self, text: str) -> list[str]:
        """The pieces left when the best-scored adjacent pair, leftmost first, is merged until none is known."""
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                s = self.score.get(parts[i] + parts[i + 1])
                if s is not None and (best is None or s > best):
                    best, at = s, i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def may_follow(self, a: int, b: int) -> bool:
        key = a << 20 | b
        known = self.stands.get(key)
        if known is None:
            if len(self.stands) > 2 * TABLE:
                self.stands.clear()
            x, y = self.pieces[a], self.pieces[b]
            known = self.stands[key] = self.merged(x + y) == [x, y]
        return known

    def encode_run(self, text: str) -> list[int]:
        """Ids of a stretch whose characters are all in the alphabet."""
        n = len(text)
        last = [-1] * (n + 1)
        width = [0] * (n + 1)
        for end, (piece, size) in self.automaton.iter(text):
            end += 1
            if last[end] < 0:
                before = end - size
                if before == 0 or (last[before] >= 0 and self.may_follow(last[before], piece)):
                    last[end], width[end] = piece, size
        out = []
        while n:
            out.append(last[n])
            n -= width[n]
        return out[::-1]

    def encode_stretch(self, text: str) -> list[int]:
        out: list[int] = []
        at = 0
        for i, ch in enumerate(text):
            if ch not in self.alphabet:
                if at < i:
                    out += self.encode_run(text[at:i])
                out += [self.bytes[b] for b in ch.encode("utf-8")]
                at = i + 1
        return out + self.encode_run(text[at:]) if at < len(text) else out

    def __missing__(self, stretch: str) -> bytes:
        import array
        import sys

        ids = array.array("I", self.encode_stretch(stretch))
        if sys.byteorder == "big":
            ids.byteswap()
        if len(stretch) <= 64:
            if len(self) >= TABLE:
                self.clear()
            self[stretch] = ids.tobytes()
        return ids.tobytes()

    def encode(self, text: str | None) -> bytes:
        """Ids with begin and end marks, four bytes each."""
        head, tail = self.begin.to_bytes(4, "little"), self.end.to_bytes(4, "little")
        if not text:
            return head + tail
        text = (MARK if self.add_prefix else "") + text.replace(" ", MARK)
        return head + b"".join(map(self.__getitem__, self.stretches(text))) + tail

    def decode(self, ids) -> str:
        """Text of ids. Control ids give nothing, a run of byte pieces is read as UTF-8, byte by byte where broken."""
        whole = b"".join(map(self.surface.__getitem__, ids))
        try:
            text = whole.decode("utf-8")
        except UnicodeDecodeError:
            text = self._decode_broken(ids)
        first = next((i for i in ids if self.surface[i]), None)
        strip = self.add_prefix and first is not None and not self.raw[first] and self.pieces[first].startswith(MARK)
        return text[1:] if strip else text

    def _decode_broken(self, ids) -> str:
        out, run = [], bytearray()
        for i in [*ids, -1]:
            if i >= 0 and self.raw[i]:
                run += self.surface[i]
                continue
            while run:
                for n in range(1, min(4, len(run)) + 1):
                    try:
                        out.append(run[:n].decode("utf-8"))
                        break
                    except UnicodeDecodeError:
                        pass
                else:
                    n = 1
                    out.append("�")
                del run[:n]
            if i >= 0:
                out.append(self.surface[i].decode("utf-8"))
        return "".join(out)


_ready: dict[str, PieceTable] = {}


def _table(vocabulary: tuple) -> PieceTable:
    """A worker's table of a vocabulary, told from others by its file's digest."""
    if vocabulary[-1] not in _ready:
        _ready.clear()
        _ready[vocabulary[-1]] = PieceTable(vocabulary)
    return _ready[vocabulary[-1]]


def tokenize(docs: DataFrame, model_path: str, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, ids (binary, little-endian 32-bit, with begin and end) and decoded (the text of those ids)."""
    import numpy as np

    small_batches(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(load(model_path))

    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _table(sent.value)
        for batch in source:
            for at in range(0, len(batch), 512):
                part = batch.slice(at, 512)
                ids = [table.encode(t) for t in part.column(1).to_pylist()]
                texts = [table.decode(np.frombuffer(x, "<u4").tolist()) for x in ids]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(ids, pa.binary()), pa.array(texts, pa.string())], ["key", "ids", "decoded"])
        table.clear()  # the worker lives on for other stages
        give_back()

    kind = docs.schema[key].dataType.simpleString()
    out = docs.select(F.col(key), F.col(text).cast("string")).mapInArrow(run, f"key {kind}, ids binary, decoded string")
    return out.withColumnRenamed("key", key)


def decode_ids(tokens: DataFrame, model_path: str, ids: str = "ids", key: str = "doc_id") -> DataFrame:
    """key and the text of an array column of ids; null gives an empty text."""
    sent = tokens.sparkSession.sparkContext.broadcast(load(model_path))

    def run(source: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _table(sent.value)
        for batch in source:
            texts = [table.decode(x or []) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["key", "text"])

    kind = tokens.schema[key].dataType.simpleString()
    return tokens.select(F.col(key), F.col(ids).cast("array<int>")).mapInArrow(run, f"key {kind}, text string").withColumnRenamed("key", key)
