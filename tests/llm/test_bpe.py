import hashlib

import numpy as np
from fusekit import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from fusekit.llm import bpe

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
LIBRARY = Tokenizer.from_file(PATH)


def same(text):
    ids = LIBRARY.encode(text, add_special_tokens=False).ids
    got = bpe.load(PATH).encode(text)
    assert np.frombuffer(got, "<u4").tolist() == ids
    assert bpe.load(PATH).decode(got) == LIBRARY.decode(ids, skip_special_tokens=False)


@settings(max_examples=300, deadline=None)
@given(st.text(max_size=60))
def test_any_text(text):
    same(text)


@pytest.mark.parametrize("text", ["", " ", "\x1c a\x85b\xa0 c ", "it's we'll I'M  x\n\n y", "a<|endoftext|>b<|endoftext|>", "ñandú çé" * 50, "abcabcab" * 400, "x" * 3000, "　​᠎1²½٣", "é 👩‍👩‍👧 ퟿"])
def test_texts(text):
    same(text)


def test_long_words_like_short_ones():
    b = bpe.load(PATH)
    for word in (b"abcdefghij" * 10, b"thethethe" * 16, bytes(range(160))):
        assert b._long_word([b.byte_id[x] for x in word]) == b._word(word)


def test_operator(spark, sf_dir):
    rows = [(1, None, 1), (2, "", None), (3, "the same", 1), (3, "the same", 2), (4, "long " * 40000, 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ids int")
    out = bpe.decode(bpe.encode(docs))
    assert out.columns == ["doc_id", "text", "ids", "decoded"]
    assert {r.doc_id: r.decoded for r in out.collect()} == {i: t or "" for i, t, _ in rows}
    assert bpe.digests(docs.limit(0)).count() == 0
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    for r in bpe.op5_bpe(spark, sf_dir).collect():
        ids = np.array(LIBRARY.encode(texts[r.doc_id], add_special_tokens=False).ids, dtype="<u4")
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(texts[r.doc_id].encode()).hexdigest())
