import zlib

import numpy as np
from fusekit import _tokenizer_assets
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from fusekit.llm import tokenfile as tf
from fusekit.llm.blocks import text_block

PATH = _tokenizer_assets.path("word_bpe_49k.json")
ENCODER = tf.WordEncoder(PATH, remembered=50)
LIBRARY = Tokenizer.from_file(PATH)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 2**32 - 1) | st.integers(0, 300), max_size=700))
def test_blocks_round_trip(values):
    ids = np.array(values, dtype=np.int64)
    f = tf.TokenFile(tf.file_bytes(np.array([3, 5]), np.array([len(ids) // 2, len(ids) - len(ids) // 2]), ids))
    assert f.ids().tolist() == values and f.document(1).tolist() == values[len(values) // 2 :]
    assert f.ids(5, 200).tolist() == values[5:205]


def test_damage_is_noticed():
    raw = bytearray(tf.file_bytes(np.array([1]), np.array([300]), np.arange(300)))
    raw[-20] ^= 1
    with pytest.raises(ValueError):
        tf.TokenFile(bytes(raw))


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text(max_size=40), min_size=1, max_size=4))
def test_words_like_the_library(texts):
    ids, first = ENCODER.encode(text_block(pa.array(texts)))
    assert [ids[a:b].tolist() for a, b in zip(first, first[1:])] == [LIBRARY.encode(t, add_special_tokens=False).ids for t in texts]


@pytest.mark.parametrize("text", ["The <|endoftext|>A<|STARTOFTEXT|> it'S It's", "İstanbul ÀB ça, ça. x.. ,a a1b2 ½ \u0301e e\u0301! <|startoftext|>", "a\x85b\u00a0c"])
def test_odd_words(text):
    ids, _ = ENCODER.encode(text_block(pa.array([text])))
    assert ids.tolist() == LIBRARY.encode(text, add_special_tokens=False).ids


def expected(rows):
    out, start = [], 0
    for i, text in sorted(rows):
        ids = np.array(LIBRARY.encode(text or "", add_special_tokens=False).ids + [1], dtype="<u4")
        out.append((i, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    return out


def test_operator(spark, sf_dir, tmp_path, monkeypatch):
    rows = [(9, ""), (4, "It's <|endoftext|> a<|startoftext|>b ÀÉ́ Σς 12½"), (7, "word " * 60000), (-3, "x"), (5, "same"), (5, "same")]
    docs = spark.createDataFrame([(i, t, 0) for i, t in rows] + [(8, None, 1)], "doc_id long, text string, start int")
    path = f"file://{tmp_path}/a"
    got = tf.read_token_files(tf.write_token_files(docs, path, partitions=3), path)
    assert sorted(map(tuple, got.collect())) == expected([*rows, (8, "")])
    empty = f"file://{tmp_path}/b"
    assert tf.read_token_files(tf.write_token_files(docs.limit(0), empty), empty).count() == 0
    whole = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    assert sorted(map(tuple, tf.op8_token_files(spark, sf_dir).collect())) == expected(whole)
