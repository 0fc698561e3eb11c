import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from fusekit.llm import packing
from tests.llm.test_jaccard import sets_of
from tests.llm.test_quality import brute as longest_repeats


def test_stages_on_the_tables(spark, sf_dir, tmp_path):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    names, seen = docs.columns, [docs]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, seen[-1], sf_dir).write.parquet(str(tmp_path / str(k)))
        seen.append(spark.read.parquet(str(tmp_path / str(k))))
        assert k == 4 or seen[-1].columns == names
    rows = [{r.doc_id: r for r in d.collect()} for d in seen[:-1]]
    for i, r in rows[0].items():  # quality rules
        w = (r.text or "").encode().split()
        longest = longest_repeats(w) if len(w) <= 250 else None
        if longest is None:
            continue
        inside = {p for k, n in enumerate(longest) if n >= 8 for p in range(k, k + 8)}
        spans = {p for k, n in enumerate(longest) if n >= 6 for p in range(k, k + n)}
        good = len(w) >= 20 and 100 * len(inside) <= 30 * len(w) and len(spans) <= 0.4 * len(w) and max(longest) <= 120
        assert (i in rows[1]) == good
    assert len(rows[2]) >= 0.97 * len(rows[1])
    sets = dict(sets_of([(i, r.text) for i, r in rows[2].items()]))
    linked = lambda a, b: 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])
    kept = sorted(rows[3])
    assert not any(linked(a, b) for k, a in enumerate(kept) for b in kept[:k])
    label = {i: i for i in sets}
    edges = [(a, b) for a in sets for b in sets if a < b and linked(a, b)]
    for _ in range(len(sets)):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    assert set(kept) == {i for i in sets if label[i] == i}
    for i, r in rows[4].items():
        assert r.n_chars == len(r.text) if r.text != rows[3][i].text else r.n_chars == rows[3][i].n_chars
    size = 60
    first = {}
    repeats = 0
    for i in sorted(rows[4]):
        w = [x.lower() for x in rows[4][i].text.encode().split()]
        for k in range(len(w) - size + 1):
            repeats += first.setdefault(tuple(w[k : k + size]), i) != i
    assert repeats == 0
    got = seen[5].groupBy("doc_id").agg(F.sum("n_tokens").alias("n")).collect()
    assert {r.doc_id: r.n for r in got} == {i: len(r.text.split()) for i, r in rows[4].items()} or {r.doc_id: r.n for r in got} == {i: len(r.text.encode().split()) for i, r in rows[4].items()}
    assert seen[5].agg(F.max("bin_tokens")).first()[0] <= packing.CAPACITY


def test_edges(spark, sf_dir):
    fine = " ".join(f"the of and word{i}" for i in range(30))
    rows = [(1, fine, "en", "s", 5), (1, fine, "en", "s", 5), (2, None, None, None, None), (None, fine + " more", "en", "s", 5), (3, "", "en", "s", 0), (4, fine, None, "t", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = spark.createDataFrame(stage(spark, docs, sf_dir).collect(), docs.schema)
        print(name, docs.count())
    assert sorted(docs.select("doc_id").toPandas().doc_id.fillna(-1)) == [-1, 1]
    assert corpus_pipeline.STAGES[4][1](spark, docs, sf_dir).count() == 2
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf_dir).count() == 0


def test_registered(spark, sf_dir):
    import __spark_entry__

    assert __spark_entry__.queries()["pipeline"](spark, sf_dir).count() > 100
