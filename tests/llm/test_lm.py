import math
from collections import Counter

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from fusekit.llm import lm
from tests.oracles import assert_equal


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 2**64 - 1), unique=True, max_size=50), st.lists(st.integers(1, 2**40) | st.integers(1, 300), max_size=50))
def test_packing(values, counts):
    values = np.array(sorted(values), dtype=np.uint64)
    assert lm.unpacked_hashes(lm.packed_hashes(values)).tolist() == values.tolist()
    assert lm.unpacked_counts(lm.packed_counts(np.array(counts, np.int64)), len(counts)).tolist() == counts


def test_packing_many():
    rnd = np.random.default_rng(3)
    values = np.unique(rnd.integers(0, 2**63, 50_001, dtype=np.uint64) * np.uint64(2))
    raw = lm.packed_hashes(values)
    assert (lm.unpacked_hashes(raw) == values).all() and len(raw) < 6.4 * len(values)


def brute(rows):
    texts = [(i, [w.lower() for w in (t or "").encode().split()]) for i, t in rows]
    c = Counter(tuple(w[k : k + n]) for _, w in texts for n in (1, 2, 3) for k in range(len(w) - n + 1))
    total = sum(len(w) for _, w in texts)
    out = []
    for i, w in texts:
        s = 0.0
        for k in range(len(w)):
            most = min(3, k + 1)
            for n in range(most, 0, -1):
                gram = tuple(w[k - n + 1 : k + 1])
                if n == 1 or c[gram] >= lm.MIN_COUNT:
                    s += math.log(c[gram] / (c[gram[:-1]] if n > 1 else total)) + (most - n) * math.log(lm.BACKOFF)
                    break
        out.append((i, len(w), round(s, 4), round(s / len(w), 5) if w else 0.0))
    return sorted(out)


@pytest.mark.parametrize("size", [300, 1 << 20])
def test_brute_force(spark, monkeypatch, size):
    monkeypatch.setattr(lm, "BLOCK_BYTES", size)
    monkeypatch.setattr(lm, "BUCKET_BYTES", size)
    rows = [(1, None), (2, ""), (3, "a b a b a B c"), (4, "the " * 700), (5, "a b c d"), (5, "a b c d"), (6, "x"), (7, "á b\n\nc")]
    df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, block int").repartition(3)
    got = sorted(map(tuple, lm.backoff_scores(df).collect()))
    assert [g[:2] for g in got] == [b[:2] for b in brute(rows)]
    assert all(abs(x - y) < 2e-4 for g, b in zip(got, brute(rows)) for x, y in zip(g[2:], (b[3], b[2])))
    assert lm.backoff_scores(df.limit(0)).count() == 0


def test_oracle(spark, sf_dir):
    assert_equal(lm.op9_backoff(spark, sf_dir), sf_dir, lm.ORACLE)


def test_count_tables(spark, monkeypatch):
    monkeypatch.setattr(lm, "BLOCK_BYTES", 300)
    texts = ["a b a b a B c", "the " * 700, "a b c d", "a b c d", None, ""]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    c = Counter(tuple(w[k : k + n]) for w in ((t or "").lower().split() for t in texts) for n in (1, 2, 3) for k in range(len(w) - n + 1))
    for least in (1, 2):
        assert sorted(r.n for r in lm.count_tables(df, min_count=least).collect()) == sorted(n for n in c.values() if n >= least)
    assert lm.count_tables(df.limit(0)).count() == 0


def test_single_occurrences_can_count(spark, monkeypatch):
    monkeypatch.setattr(lm, "MIN_COUNT", 1)
    rows = [(1, "a b c"), (2, "a b d"), (3, "x y")]
    got = sorted((r.doc_id, r.log_score) for r in lm.backoff_scores(spark.createDataFrame(rows, "doc_id long, text string"), min_count=1).collect())
    assert all(abs(s - b[2]) < 2e-4 for (_, s), b in zip(got, brute(rows)))


def test_more_partitions_for_more_text(spark, monkeypatch):
    monkeypatch.setattr(lm, "BUCKET_BYTES", 700)
    df = spark.createDataFrame([(i, "some words here and there " * 20) for i in range(40)], "doc_id long, text string")
    assert lm.bucket_count(df) == -(-40 * 26 * 20 // 700) == 30
    assert sorted(map(tuple, lm.backoff_scores(df).collect()))[0][1] == 100
