import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from fusekit.llm import quality as q
from fusekit.llm.blocks import text_block, words_of
from tests.oracles import assert_equal


def brute(words):
    n, out = len(words), []
    for i in range(n):
        best = 0
        for j in range(n):
            if i != j:
                k = 0
                while i + k < n and j + k < n and words[i + k] == words[j + k]:
                    k += 1
                best = max(best, k)
        out.append(best)
    return out


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.sampled_from("abc"), max_size=30), min_size=1, max_size=5))
def test_longest_repeats_equal_brute_force(texts):
    block = words_of(text_block(pa.array([" ".join(t) for t in texts])))
    last = np.repeat(block.first[1:], block.counts)
    symbols = q.mix(q.word_hashes(block) + block.doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    assert q.longest_repeats(symbols, last).tolist() == [x for t in texts for x in brute(t)]


def test_edges(spark):
    long = " ".join(["spam"] * 5000)
    rows = [(1, None, "x"), (2, "", "x"), (3, " \n\t", "x"), (4, long, None), (5, "á b\x85c " + " ".join(f"w{i}" for i in range(30)), "x"), (5, "á b\x85c " + " ".join(f"w{i}" for i in range(30)), "x"), (6, "a#|\na#|\n\n\na#|", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, kept string")
    got = [r.asDict() for r in q.judge_texts(docs).orderBy("doc_id").collect()]
    assert [g["n_words"] for g in got] == [0, 0, 0, 5000, 32, 32, 3]
    assert got[3]["n_repeat_words"] == 5000 and not got[3]["kept"] and got[4] == got[5] and got[4]["kept"]
    assert got[4]["word_chars"] == 1 + 3 + sum(len(f"w{i}") for i in range(30))
    assert got[6]["n_dup_lines"] == 2 and got[6]["n_symbols"] == 6
    assert q.judge_texts(docs.limit(0)).count() == 0
    kept = q.kept_rows(docs)
    assert kept.columns == docs.columns and kept.count() == 2
    assert q.repeated_spans(docs.filter("doc_id = 4")).collect()[0][1:] == (0, 5000)


def test_oracle(spark, sf_dir):
    assert_equal(q.op10_quality(spark, sf_dir), sf_dir, q.ORACLE)
