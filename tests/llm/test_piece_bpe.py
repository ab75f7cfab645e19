import hashlib
import random

import numpy as np
from rr import _tokenizer_assets
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st

from rr.llm import piece_bpe, queries

PATH = _tokenizer_assets.path("piece_bpe_32k.model")
TABLE = piece_bpe.PieceTable(piece_bpe.load(PATH))
SP = sentencepiece.SentencePieceProcessor(model_file=PATH)


@settings(max_examples=400, deadline=None)
@given(st.text(max_size=60) | st.text(alphabet="ab ▁\nthe.1é", max_size=60))
def test_random_texts(text):
    want = SP.encode(text, add_bos=True, add_eos=True)
    got = np.frombuffer(TABLE.encode(text), "<u4").tolist()
    assert got == want and TABLE.decode(got) == SP.decode(want)


def test_random_ids():
    r = random.Random(5)
    for _ in range(500):
        ids = [r.choice([r.randrange(300), r.randrange(32000)]) for _ in range(r.randrange(9))]
        assert TABLE.decode(ids) == SP.decode(ids)


def test_rows(spark, messy, nothing, docs, sf):
    for df in (messy, docs):
        text = {r.doc_id: r.text for r in df.collect()}
        out = piece_bpe.tokenize(df, PATH).collect()
        assert len(out) == df.count()
        for r in out:
            want = SP.encode(text[r.doc_id] or "", add_bos=True, add_eos=True)
            assert np.frombuffer(r.ids, "<u4").tolist() == want and r.decoded == SP.decode(want)
    assert piece_bpe.tokenize(nothing, PATH).count() == 0
    q = queries.op6_piece_bpe(spark, sf).first()
    ids = SP.encode({r.doc_id: r.text for r in docs.collect()}[q.doc_id], add_bos=True, add_eos=True)
    assert (q.n_tokens, q.ids_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest())
    back = piece_bpe.decode_ids(spark.createDataFrame([(1, [1, 264, 13, 2]), (2, None)], "doc_id long, ids array<int>"), PATH)
    assert {r.doc_id: r.text for r in back.collect()} == {1: SP.decode([1, 264, 13, 2]), 2: ""}


def test_vocabularies_are_told_apart():
    """Two vocabularies alike in size, last piece and marks don't share a worker's table."""
    pieces, scores, types, *rest, digest = piece_bpe.load(PATH)
    other = [*pieces[:-2], pieces[-2] + "zq", pieces[-1]]
    one, two = piece_bpe._table((pieces, scores, types, *rest, digest)), piece_bpe._table((other, scores, types, *rest, "x"))
    assert one is not two and two.pieces[-2] != one.pieces[-2] and piece_bpe._table((other, scores, types, *rest, "x")) is two
