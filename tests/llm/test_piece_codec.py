import random

import numpy as np
from answergraph import _tokenizer_assets
import pytest
import sentencepiece
from answergraph.llm.piece_codec import PieceCodec, op9_pieces, piece_ids

PATH = _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def both():
    with open(PATH, "rb") as f:
        return PieceCodec(f.read()), sentencepiece.SentencePieceProcessor(model_file=PATH)


def ids(codec, texts):
    return [np.frombuffer(b, dtype="<u4").tolist() for b in codec.encode_batch(texts)]


def test_odd_texts(both):
    codec, library = both
    texts = ["", " ", "  a  b ", "\n\nx\ty", "é́ ﬁ", "日本語のテキスト", "😀😀 ok", "a" * 500, "ab" * 3000, " " * 70, "x" + " " * 33 + "y", "▁x", "the  the", "0123456789" * 30, "naïve — “quoted”", "a\0b", "﻿x"]
    texts = [t for t in texts if "\0" not in t]
    got = ids(codec, texts)
    assert got == library.encode(texts)
    assert [codec.decode(g) for g in got] == [library.decode(g) for g in got]
    assert ids(codec, [None]) == [[]] and ids(codec, ["a\0b"])[0]


def test_random_texts(both):
    codec, library = both
    rng = random.Random(3)
    syllables = "the ing er on ion tion and ch sch ung é ö ñ que del über x zz 12 7 . , - ( \n \t   中 й".split(" ")
    texts = ["".join(rng.choice([*syllables, " "]) for _ in range(rng.randint(1, 300))) for _ in range(400)]
    assert ids(codec, texts) == library.encode(texts)


def test_given_documents(both, spark):
    _, library = both
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    want = {r.doc_id: r.text for r in docs.collect()}
    for r in piece_ids(docs).collect():
        assert r.ids == library.encode(want[r.doc_id]) and r.decoded == want[r.doc_id]
    odd = spark.createDataFrame([(None, None, 1), (1, "", 2), (1, "", 2)], "doc_id long, text string, ids int")
    assert [(r.ids, r.decoded) for r in piece_ids(odd).collect()] == [([], "")] * 3
    assert piece_ids(odd.limit(0)).count() == 0
