import zlib

import numpy as np
import pytest

from fusekit.llm import langid as L


def slow_mixture(model, text, rounds=200):
    first, buckets, counts = L.trigrams([text])
    p = np.full(len(model.languages), 1 / len(model.languages))
    for _ in range(rounds):
        new = np.zeros_like(p)
        for b, c in zip(buckets, counts):
            joint = p * model.likelihood[b]
            new += c * joint / joint.sum()
        p = new / counts.sum()
    return p


@pytest.fixture(scope="module")
def model(spark):
    return L.fit(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").filter(~L.held_out()))


def test_held_out_accuracy(spark, model):
    got = L.op6_langid(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    tested = [r for r in got if r.held_out and r.lang]
    assert len(got) == 1000 and sum(r.lang_pred == r.lang for r in tested) >= 0.97 * len(tested)
    assert all(0 <= r.score <= 1 for r in got)


def test_mixture(spark, model):
    docs = {r.lang: r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").filter("length(text) between 1500 and 3000").collect()}
    a, b = "en", "de"
    text = docs[a][:1400] + " " + docs[b][:700]
    got, _ = L.shares(model, [text, docs[a]])
    want = slow_mixture(model, text)
    names = list(model.languages)
    assert np.abs(got[0] - want).max() < 0.08 and (got[0] > 0).sum() == 2
    assert got[0][names.index(a)] > got[0][names.index(b)] > 0.2
    assert (got[1] > 0).sum() == 1 and got[1][names.index(a)] == 1


def test_edges(spark, model):
    rows = [(1, None, "x"), (2, "", "x"), (3, " 12 %%% ", None), (4, "a", "x"), (5, "the " * 50000, "x"), (6, "the and of", "y"), (6, "the and of", "y")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score string")
    got = {r.doc_id: r for r in L.identify(docs, model).collect()}
    assert [got[i].lang_pred for i in (1, 2, 3)] == ["und"] * 3 and got[1].score == 0 and got[5].lang_pred == "en" and got[6].lang_pred == "en"
    assert got[4].lang_pred in model.languages
    assert L.identify(docs.limit(0), model).count() == 0
    empty = L.fit(docs.select("doc_id", "text", L.F.lit(None).cast("string").alias("lang")))
    assert {r.lang_pred for r in L.identify(docs, empty).collect()} == {"und"}
    kept = L.confident(docs, model)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} >= {5, 6}


def plain_predictions(rows, held):
    """The method word for word: counts of hashed trigrams, expectation-maximisation, penalised choice, one text at a time."""
    import math
    from collections import Counter

    def entries(text):
        raw = bytes(32 if 9 <= b <= 13 else b + 32 if 65 <= b <= 90 else b for b in f" {text or ''} ".encode())
        return Counter((((raw[i] << 16 | raw[i + 1] << 8 | raw[i + 2]) * 2654435761) % 2**32) >> 17 for i in range(len(raw) - 2))

    langs = sorted({r.lang for r in rows if r.lang and not held(r)})
    seen = {g: Counter() for g in langs}
    for r in rows:
        if r.lang and not held(r):
            seen[r.lang] += entries(r.text)
    total = {g: sum(c.values()) + 0.05 * L.BUCKETS for g, c in seen.items()}
    like = lambda g, b: (seen[g][b] + 0.05) / total[g]

    def mix(e, share):
        for _ in range(L.ROUNDS):
            new = dict.fromkeys(share, 0.0)
            for b, c in e.items():
                z = sum(share[g] * like(g, b) for g in share)
                for g in share:
                    new[g] += c * share[g] * like(g, b) / z
            share = {g: x / sum(e.values()) for g, x in new.items()}
        return share, sum(c * math.log(sum(share[g] * like(g, b) for g in share)) for b, c in e.items())

    out = {}
    for r in rows:
        if not any(map(str.isalpha, r.text or "")):
            out[r.doc_id] = ("und", 0.0)
            continue
        e = entries(r.text)
        single = {g: sum(c * math.log(like(g, b)) for b, c in e.items()) for g in langs}
        top = max(single.values())
        weight = {g: math.exp((x - top) / L.OVERLAP) for g, x in single.items()}
        chosen, best = {next(g for g in langs if single[g] == top): 1.0}, top / L.OVERLAP
        full, _ = mix(e, dict.fromkeys(langs, 1 / len(langs)))
        order = sorted(langs, key=lambda g: -full[g])
        for size in range(2, min(len(langs), L.MOST_LANGUAGES) + 1):
            if full[order[size - 1]] <= L.LEAST_SHARE:
                break
            start = {g: full[g] / sum(full[h] for h in order[:size]) for g in order[:size]}
            got, loglik = mix(e, start)
            value = loglik / L.OVERLAP - (size - 1) * math.log(max(sum(e.values()) / L.OVERLAP, 2))
            if value > best:
                chosen, best = got, value
        win = min(chosen, key=lambda g: (-chosen[g], g))
        out[r.doc_id] = (win, chosen[win] * min(1.0, sum(weight[g] for g in chosen if chosen[g] > 0) / sum(weight.values())))
    return out


def test_predictions_against_the_plain_method(spark, sf_dir):
    rows = [r for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    want = plain_predictions(rows, lambda r: zlib.crc32(str(r.doc_id).encode()) % 5 == 0)
    got = {r.doc_id: r for r in L.op6_langid(spark, sf_dir).collect()}
    assert set(got) == set(want)
    for i, (lang, score) in want.items():
        assert got[i].lang_pred == lang and abs(got[i].score - score) < 1e-6, i


def test_ties_go_by_name(spark):
    rows = [(i, "same words here", g) for i, g in enumerate(["b", "a", "c"] * 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = L.identify(docs, L.fit(docs)).collect()
    assert {r.lang_pred for r in out} == {"a"} and all(abs(r.score - 1 / 3) < 1e-9 for r in out)
