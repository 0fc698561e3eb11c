import dataclasses
import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from fusekit import queries as q
from fusekit.functions.similarity import jaro_winkler_value, segment_keys, similar_strings
from fusekit.operators import detect as D
from fusekit.operators import match as M

TRUTH = {(("name",), ("client",)), (("nation",), ("country_code",)), (("balance",), ("saldo",)), (("segment",), ("industry",))}


def test_assignment_is_optimal():
    r = random.Random(1)
    for _ in range(200):
        p, k = r.randint(1, 5), r.randint(1, 5)
        m = [[r.choice([0, r.random(), 0.5]) for _ in range(k)] for _ in range(p)]
        best = max(sum(m[i][s[i]] for i in range(p) if s[i] < k) for s in itertools.permutations(range(max(p, k))))
        assert abs(sum(m[i][j] for i, j in M.hungarian(m)) - best) < 1e-9 >= sum(m[i][j] for i, j in M.greedy(m)) - best - 1e-9
    assert [(c.left, c.right) for c in M.assign({("a", "x"): 0.9, ("a", "y"): 0.8, ("b", "x"): 0.8})] == [(("a",), ("y",)), (("b",), ("x",))]


def test_schemas_are_matched(spark, sf_dir):
    a, b, c = (q.source(spark, sf_dir, x) for x in ("crm_a", "crm_b", "crm_c"))
    assert {(x.left, x.right) for x in M.match(a, b, "a_id", "rec_no")} == TRUTH
    found = M.match_complex(a, c, "a_id", "cid", M.seed_duplicates(a, c, "a_id", "cid", 8))
    assert (("name",), ("first_name", "last_name")) in {(x.left, x.right) for x in found}
    plain = M.assign(M.similarity_matrix(a, c, "a_id", "cid", M.seed_duplicates(a, c, "a_id", "cid", 8)))
    assert sum(x.score for x in found) >= sum(x.score for x in plain)


def test_crawl_reaches_the_children(spark, sf_dir):
    found = M.match_crawl(q.schema_catalog(spark, sf_dir), ("crm_a", "crm_b"), min_table_score=0.2)
    assert {(("placed_on",), ("bought",)), (("amount",), ("total",))} <= {(c.left, c.right) for c in found["a_orders", "b_purchases"]}
    assert q.schema_catalog(spark, sf_dir).children("crm_a") == ["a_orders"]


def test_crawl_goes_both_ways(spark, sf_dir):
    """From the children to the tables that they refer to."""
    found = M.match_crawl(q.schema_catalog(spark, sf_dir), ("a_orders", "b_purchases"), min_table_score=0.2)
    assert set(found) == {("a_orders", "b_purchases"), ("crm_a", "crm_b")}
    assert (("name",), ("client",)) in {(c.left, c.right) for c in found["crm_a", "crm_b"]}


def test_fewer_seeds_only_where_there_are_fewer_pairs(spark):
    a = spark.createDataFrame([(i, "same words") for i in range(6)], "id long, t string")
    assert M.seed_duplicates(a, a.withColumnRenamed("id", "no"), "id", "no", 4).count() == 4
    assert M.seed_duplicates(a, a.withColumnRenamed("id", "no"), "id", "no", 9).count() == 6


def test_segments_lose_no_similar_pair():
    r = random.Random(2)
    for _ in range(2000):
        a = "".join(r.choice("abc") for _ in range(r.randint(0, 16)))
        b = list(a)
        for _ in range(r.randint(0, 3)):
            b[r.randint(0, len(b)) : r.randint(0, len(b))] = r.choice(["", "a", "b"])
        a, b = sorted((a, "".join(b)), key=len)
        if b and 1 - D._edit(a, b) / len(b) >= 0.8:
            assert set(segment_keys(a, 0.8)[0]) & set(segment_keys(b, 0.8)[1]), (a, b)


def test_keys_lose_no_similar_pair_of_any_length():
    r = random.Random(5)
    for tau in (0.5, 0.7, 0.8, 0.9, 1.0):
        for _ in range(400):
            b = list(a := "".join(r.choice("abcdef") for _ in range(r.randint(0, 30))))
            for _ in range(r.randint(0, 6)):
                b[r.randint(0, len(b)) : r.randint(0, len(b))] = r.choice(["", "a", "x"])
            a, b = sorted((a, "".join(b)), key=len)
            if b and 1 - D._edit(a, b) / len(b) >= tau:
                assert set(segment_keys(a, tau)[0]) & set(segment_keys(b, tau)[1]), (a, b, tau)


def test_similar_strings_are_all_found_and_no_keys_broadcast(spark):
    """What Python makes of a few MB of strings is a hundred times as much: a broadcast of it filled the driver."""
    r = random.Random(6)
    words = {"".join(r.choice("aeilmnrst") for _ in range(r.choice([6, 14, 15, 22]))) for _ in range(60)}
    words |= {w[:3] + "x" + w[4:] for w in words} | {w[:-1] for w in words} | {"", "é", "ab ba"}
    found = similar_strings(spark.createDataFrame([(w,) for w in words], "v string"), 0.8)
    assert "Broadcast" not in found._jdf.queryExecution().executedPlan().toString()
    want = {(a, b) for a in words for b in words if not a + b or 1 - D._edit(a, b) / max(len(a), len(b)) >= 0.8}
    rows = found.collect()
    assert {(x.u, x.v) for x in rows} == want and len(rows) == len(want)


def test_random_names_have_few_candidates():
    """Pairs that only agree in three or four characters grew with the square of the names."""
    r = random.Random(7)
    name = lambda: "".join(r.choice("aeioulmnrstbdkpv") for _ in range(6)) + " " + "".join(r.choice("aeioulmnrstbdkpv") for _ in range(8))
    known = [(set(m), set(t)) for m, t in (segment_keys(name(), 0.8) for _ in range(1500))]
    assert sum(bool(x[0] & y[1]) for x, y in itertools.combinations(known, 2)) < 100


def test_pairs_beyond_the_limit_of_all_and_filtered(spark, sf_dir):
    rows = q.crm(spark, sf_dir).localCheckpoint()
    uniform = dataclasses.replace(D.linkage_config(D.CRM), theta_poss=0.9, theta_sure=0.95)
    for mode, config in (("all", D.CRM), ("filtered", D.CRM), ("filtered", uniform)):
        want = {tuple(x) for x in q.possible_pairs(rows, config, mode).collect()}
        assert want and {tuple(x) for x in q.possible_pairs(rows, config, mode, limit=10).collect()} == want


def test_schemas_are_described_by_their_rows(spark, sf_dir):
    df = spark.createDataFrame([(1, "a", None, 2), (1, None, None, 3)], "id int, t string, never string, no int")
    schema, key = M.described(df, "id")
    assert schema.names == ["id", "t", "no"] and key is None and M.described(df, "no")[1] == "no"
    assert M.described(df.limit(0), "no") == (df.select().schema, None)
    a = q.source(spark, sf_dir, "crm_a")
    assert M.described(a, "a_id") == (a.schema, "a_id")


def test_best_pairs_among_copies(spark, monkeypatch):
    """Copies of a text made pairs with all copies of another; their least ids alone are scored now."""
    a = spark.createDataFrame([(i, f"item{i % 3} red", i % 3) for i in range(30)], "id long, t string, p int")
    b = spark.createDataFrame([(100 + i, f"item{i % 3} {'red' if i % 2 else 'blue'}", i % 3) for i in range(30)], "no long, t string, p int")
    made, real = {}, M.written
    monkeypatch.setattr(M, "written", lambda df, name: made.setdefault(name, real(df, name)) if name == "partial" else real(df, name))
    got = [tuple(r) for r in M.seed_candidates(a, b, "id", "no", 40).limit(40).collect()]
    assert made["partial"].count() <= 18
    full = sorted((i, 100 + j) for i in range(30) for j in range(30) if i % 3 == j % 3 and j % 2)
    assert [x[:2] for x in got] == full[:40] and len({x[2] for x in got}) == 1


def test_jaro_winkler():
    assert round(jaro_winkler_value("martha", "marhta"), 4) == 0.9611 and jaro_winkler_value("", "a") == 0 and jaro_winkler_value("x", "x") == 1


def test_classes_at_the_thresholds(spark):
    df = spark.createDataFrame([("a", "b", s) for s in (0.4999, 0.5, 0.6, 0.6001)], "id1 string, id2 string, sim double")
    assert [r[3] for r in D.classify(df, 0.6, 0.5).orderBy("sim").collect()] == ["non", "possible", "possible", "sure"]


ROWS = [("t1", "alpha beta", 10.0, None), ("t2", "alpha beta", 10.5, "x"), ("t3", "alpha betb", None, "x"), ("t4", "gamma", 0.0, "y"), ("t5", "gamma", 0.0, None), ("t6", None, None, None), ("t7", "omega", 500.0, "z")]
CONFIG = D.Config((D.Attribute("s"), D.Attribute("n"), D.Attribute("c")))


def sims(spark, rows, mode="all"):
    df = spark.createDataFrame(rows, "tuple_id string, s string, n double, c string")
    return {(r.id1, r.id2): r.sim for r in D.compare(df, CONFIG, mode).collect()}


def test_modes_agree(spark):
    every = {k: v for k, v in sims(spark, ROWS).items() if v >= 0.5}
    assert every and every == {k: v for k, v in sims(spark, ROWS, "filtered").items() if v >= 0.5} == {k: v for k, v in sims(spark, ROWS, "blocked").items() if v >= 0.5}


def test_missing_is_neutral_and_contradiction_is_not(spark):
    base = sims(spark, ROWS)
    assert base["t4", "t5"] == 1.0  # y against nothing
    assert base["t1", "t6"] == 0.0
    worse = [(*r[:3], "w") if r[0] == "t5" else r for r in ROWS]
    assert sims(spark, worse)["t4", "t5"] < 1.0


def test_bound_is_no_less_than_the_similarity(spark, sf_dir):
    rows = q.crm(spark, sf_dir).filter("ref % 1000000 < 90")
    kinds = {a.name: rows.schema[a.name].dataType for a in D.CRM.attributes}
    ready = D.with_signatures(D.weighted(rows, D.CRM), D.CRM).cache()
    wide = [c for c in ready.columns if c.split("__")[0] in kinds]
    met = ready.select(F.col("tuple_id").alias("id1"), *[F.col(c).alias(f"l_{c}") for c in wide]).join(ready.select(F.col("tuple_id").alias("id2"), *[F.col(c).alias(f"r_{c}") for c in wide]), F.col("id1") < F.col("id2"))
    both = D.pair_similarity(met.withColumn("bound", D.filter_bound(kinds, D.CRM)), kinds, D.CRM)
    assert both.filter("bound < sim").count() == 0 and both.filter("bound < 0.5").count() > 0


def test_signatures_count_characters_in_one_pass(spark):
    texts = [None, "", "a", "aaaaaa", "Zoë q", "\U0001f600ab", *("".join(random.Random(i).choices("abcdefghijklmnop xyz", k=i)) for i in range(1, 40))]
    df = spark.createDataFrame([(t,) for t in texts], "t string").withColumn("g", D.signature("t"))
    for r in df.collect():
        bits = None if r.t is None else sum((1 << min(4, sum(ord(c) % 16 == k for c in r.t))) - 1 << 4 * k for k in range(16))
        assert r.g == (bits if bits is None or bits < 1 << 63 else bits - (1 << 64)), r.t
    assert df._jdf.queryExecution().optimizedPlan().toString().count("lambdafunction") <= 2


def test_no_plan_holds_all_blocks(spark, sf_dir, monkeypatch):
    """What a driver keeps of a plan mustn't grow with the attributes and the blocks."""
    plans, real = [], D.written
    monkeypatch.setattr(D, "written", lambda df, name: plans.append(df._jdf.queryExecution().optimizedPlan().toString()) or real(df, name))
    D.compare(q.crm(spark, sf_dir), D.CRM)
    assert max(p.count("Join ") for p in plans) <= 6 and max(map(len, plans)) < 30_000


def test_neighbours_take_weights_from_a_table(spark, sf_dir):
    plan = D.compare(q.crm(spark, sf_dir), D.CRM, "sorted_neighborhood", key="name", window=5)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join ") <= 6


def test_bounds_are_counted_without_pairs(spark, sf_dir, monkeypatch):
    rows = q.crm(spark, sf_dir).filter("ref % 1000000 < 90")
    rows = rows.withColumn("name", F.expr("CASE WHEN ref % 7 = 0 THEN NULL WHEN ref % 11 = 0 THEN '' ELSE name END")).withColumn("balance", F.expr("CASE WHEN ref % 5 = 0 THEN 0.0 WHEN ref % 13 = 0 THEN NULL ELSE balance END"))
    kinds = {a.name: rows.schema[a.name].dataType for a in D.CRM.attributes}
    ready = D.written(D.with_signatures(D.weighted(rows, D.CRM), D.CRM), "signed")
    for some in (ready, ready.filter("name IS NOT NULL"), ready.limit(1)):  # every row has a name: only pairs with similar ones are looked at
        wide = [c for c in some.columns if c.split("__")[0] in kinds]
        met = some.select(F.col("tuple_id").alias("id1"), *[F.col(c).alias(f"l_{c}") for c in wide]).join(some.select(F.col("tuple_id").alias("id2"), *[F.col(c).alias(f"r_{c}") for c in wide]), F.col("id1") < F.col("id2"))
        want = q.E.filter_stats(met.select(D.filter_bound(kinds, D.CRM).alias("bound")), 0.5).first()
        for size in (1 << 16, 13):
            monkeypatch.setattr(D, "_CELL_ROWS", size)
            assert tuple(D.count_bounds(some, D.CRM).first()) == (want.all_pairs, want.compared)


def test_bound_with_sets(spark, sf_dir):
    rows = q.crm_with_children(spark, sf_dir).filter("ref % 1000000 < 50")
    config = q.children_config(True)
    every = {(r.id1, r.id2): r.sim for r in D.compare(rows, config, "all").collect() if r.sim >= 0.5}
    assert every and every == {(r.id1, r.id2): r.sim for r in D.compare(rows, config, "filtered").collect() if r.sim >= 0.5}


def test_sets():
    assert D.set_terms(["a", "b"], [1.0, 2.0], ["b", "c"], [3.0, 1.5], 0.8, False) == (2.0, 3.0)
    assert D.set_terms([], [], ["a"], [1.0], 0.8, False) == (0.0, 0.0)
    assert D.set_terms([10.0], [1.0], [10.5], [2.0], 0.8, True)[1] == 1.0


def test_nearly_equal_identifiers_say_nothing(spark, sf_dir):
    """Names like Customer#000000001 are all similar to each other: their soft IDF tends to 0."""
    rows = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").cast("string").alias("tuple_id"), "c_name")
    idf = D.soft_idf(rows, D.Attribute("c_name"), rows.count())
    assert idf.agg(F.max("w")).first()[0] < 0.5


def test_cannot_links_are_reported(spark):
    pairs = lambda *p: spark.createDataFrame(list(p), "id1 string, id2 string")
    kept, broken = D.edit_clusters(pairs(("a", "b"), ("b", "c"), ("a", "c")), pairs(("d", "c")), pairs(("c", "a")))
    assert sorted(map(tuple, kept.collect())) == [("a", "b"), ("b", "c"), ("c", "d")]
    assert [tuple(r) for r in broken.collect()] == [("a", "c")]


def test_children_do_not_lower_accuracy(spark, sf_dir):
    rows = q.crm_with_children(spark, sf_dir).filter("ref % 1000000 < 60")
    truth = q.crm_truth(spark, sf_dir).join(rows.select(F.col("tuple_id").alias("id1")), "id1", "left_semi").join(rows.select(F.col("tuple_id").alias("id2")), "id2", "left_semi")
    f1 = {}
    for children in (False, True):
        pairs = D.compare(rows, q.children_config(children), "filtered")
        f1[children] = max(r.f1 for r in q.E.pair_prf(pairs, truth, [0.5, 0.6, 0.7, 0.8]).collect())
    assert f1[True] >= f1[False]


@pytest.mark.parametrize("format", ["csv", "json", "orc", "parquet", "xml"])
def test_sources_in_every_format(spark, sf_dir, tmp_path, format):
    from fusekit.sources.catalog import SourceCatalog

    part = q.source(spark, sf_dir, "shop_x").filter("sku < 50")
    options = {"csv": {"header": "true", "inferSchema": "true"}, "xml": {"rowTag": "row"}}.get(format, {})
    part.write.format(format).options(**options).save(str(tmp_path / format))
    catalog = SourceCatalog(spark)
    catalog.register_files("shop", format, str(tmp_path / format), options, key="sku")
    got = catalog.frame("shop").select(*[F.col(c).cast(part.schema[c].dataType) for c in part.columns])
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, part.collect()))
    assert catalog.verify_clean("shop") and catalog.describe().count() == 1


def test_lsh_reads_whole_texts(spark, tmp_path):
    r = random.Random(4)
    fresh = lambda n: " ".join(f"w{r.randrange(10**6)}" for _ in range(n))
    head, body = fresh(60), fresh(600)
    rows = [(1, fresh(60) + " " + body), (2, fresh(60) + " " + body), (3, head + " " + fresh(600)), (4, head + " " + fresh(600)), (5, "short"), (6, "short"), (7, None), (8, ""), *((i, "copy " * 200) for i in range(20, 30))]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {(int(a), int(b)) for a, b in q.lsh_documents(spark, str(tmp_path)).collect()}
    assert got == {(1, 2), (5, 6), *((20, i) for i in range(21, 30))}
    a = D.least_hashes("x" * 30 + body * 60, 8, 24)
    step, D._LSH_STEP = D._LSH_STEP, 1000
    assert (D.least_hashes("x" * 30 + body * 60, 8, 24) == a).all()
    D._LSH_STEP = step


def test_all_children_are_compared(spark, monkeypatch):
    """Each source lacks other orders of one customer; the first 30 of both hardly agree."""
    days = [f"20{20 + i // 12}-{i % 12 + 1:02d}-01" for i in range(70)]
    tables = {
        "integrated": spark.createDataFrame([("crm_a:1", "crm_a", 1, "n"), ("crm_b:1", "crm_b", 1, "n")], "tuple_id string, source_id string, ref long, name string"),
        "a_orders": spark.createDataFrame([(1, d, float(i)) for i, d in enumerate(days) if i % 2 or i >= 40], "a_ref long, placed_on string, amount double"),
        "b_purchases": spark.createDataFrame([(1, d, float(i)) for i, d in enumerate(days) if i % 2 == 0 or i >= 40], "client_ref long, bought string, total double"),
    }
    monkeypatch.setattr(q, "source", lambda spark, sf_dir, name: tables[name])
    got = {r.tuple_id: r for r in q.crm_with_children(spark, "").collect()}
    a, b = got["crm_a:1"], got["crm_b:1"]
    assert a.days == [d for i, d in enumerate(days) if i % 2 or i >= 40] and b.days == [d for i, d in enumerate(days) if i % 2 == 0 or i >= 40]
    assert len(a.amounts) == len(b.amounts) == 50
    assert D.set_terms(a.days, [1.0] * 50, b.days, [1.0] * 50, 0.99, False) == (30.0, 50.0)


def test_equal_values_meet_as_all_do():
    r = random.Random(8)
    for _ in range(300):
        x, y = ([r.choice("abcdefgh") * r.randint(1, 3) for _ in range(r.randint(1, 9))] for _ in range(2))
        wx, wy = ([r.random() for _ in v] for v in (x, y))
        want = D.set_terms([*x, "z" * 150], [*wx, 0.0], [*y, "v" * 150], [*wy, 0.0], 0.99, False)
        assert D.set_terms(x, wx, y, wy, 0.99, False)[0] == pytest.approx(want[0])


def test_seeds_are_the_best_by_all_tokens(spark):
    """The best pairs share few rare tokens and many frequent ones; without rare tokens the cap is raised."""
    common = " ".join(f"c{j}" for j in range(400))
    a = [(i, f"r{i} {common}") for i in range(60)] + [(100 + i, f"s d{i % 5}") for i in range(40)]
    b = [(i, f"r{i} {common}") for i in range(60)] + [(100 + i, f"s e{i % 5}") for i in range(40)]
    x, y = (spark.createDataFrame(v, "id long, text string") for v in (a, b))
    got = M.seed_candidates(x, y, "id", "id", 5, max_df=100, overfetch=0).limit(5).collect()
    assert [(r.id_a, r.id_b, r.score) for r in got] == [(i, i, 1.0) for i in range(5)]
    few = spark.createDataFrame([(i, f"v{i % 2}") for i in range(200)], "id long, text string")
    assert [(r.id_a, r.id_b, r.score) for r in M.seed_candidates(few, few, "id", "id", 3).limit(3).collect()] == [(0, 0, 1.0), (0, 2, 1.0), (0, 4, 1.0)]


def test_similar_numbers_are_counted_without_pairs(spark):
    r = random.Random(8)
    values = [0.0, -0.5, 0.5, 8.0, 10.0, 12.5, 12.0, 15.0, 4.0, 5.0] + [round(r.uniform(-50, 50), 1) for _ in range(150)] + [float(r.randint(-30, 30)) for _ in range(80)] + [10.0 ** r.uniform(-8, 8) for _ in range(40)]
    for tau in (0.8, 0.9, 0.5, 1.0):
        df = spark.createDataFrame([(v,) for v in [*values, None, float("nan"), float("inf")]], "n double").repartition(3)
        got = {x.value: x.n_similar for x in D.soft_idf(df, D.Attribute("n", tau), len(values)).collect()}
        near = lambda a, b: 1.0 if a == b == 0 else 1 - min(1.0, abs(a - b) / max(abs(a), abs(b)))
        assert got == {a: sum(near(a, b) >= tau for b in values) for a in set(values)}, tau
    days = spark.sql("SELECT date_add(DATE'1970-03-01', cast(id * 7 as int)) AS d FROM range(60)")
    got = {x.value: x.n_similar for x in D.soft_idf(days, D.Attribute("d"), 60).collect()}
    assert len(got) == 60 and all(n > 1 for n in got.values())


def test_blocks_lose_no_pair_on_random_rows(spark):
    """Nulls, frequent and rare values, numbers, sets: the same pairs as all comparisons give."""
    for seed in range(2):
        r = random.Random(seed)
        word = lambda: "".join(r.choice("abcd") for _ in range(r.choice([1, 4, 8])))  # noqa: E731, B023
        rows = []
        for i in range(70):
            name = r.choice([None, "smith", "smith", word() + " " + word(), word() + " " + word()])
            rows.append((f"t{i:02}", name, r.choice([None, r.uniform(1, 99), 7.0, -7.0, 0.0]), r.choice([None, "x", "y"]), r.choice([None, [], sorted({word() for _ in range(r.randint(1, 3))})])))
        for i in range(0, 40, 2):
            old = rows[r.randrange(len(rows))]
            rows.append((f"u{i:02}", old[1] and r.choice([old[1], old[1] + "a"]), old[2] and old[2] * r.choice([1, 1.1, 3]), old[3], old[4]))
        df = spark.createDataFrame(rows, "tuple_id string, s string, n double, c string, k array<string>")
        config = D.Config((*CONFIG.attributes, D.Attribute("k", 0.99, True)))
        want = {(x.id1, x.id2): x.sim for x in D.compare(df, config, "all").collect() if x.sim >= 0.5}
        assert want and want == {(x.id1, x.id2): x.sim for x in D.compare(df, config, "blocked").collect() if x.sim >= 0.5}


def test_blocks_of_sets_lose_no_pair(spark):
    """Sets of all sizes of a few frequent elements, some repeated: the same pairs as all comparisons give."""
    r = random.Random(5)
    rows = [(f"t{i:03}", r.choice([None, f"name {i}"]), float(i % 3), None, [r.choice("abcdefghijklmnopqrstuvwxyz") + r.choice("01") for _ in range(r.choice([0, 1, 2, 4, 8, 8, 8, 40]))]) for i in range(160)]
    rows += [(f"u{i:03}", None, rows[i][2], None, rows[i][4][: max(1, len(rows[i][4]) * 2 // 3)]) for i in range(0, 160, 5)]
    df = spark.createDataFrame(rows, "tuple_id string, s string, n double, c string, k array<string>")
    config = D.Config((*CONFIG.attributes, D.Attribute("k", 0.99, True)))
    want = {(x.id1, x.id2): x.sim for x in D.compare(df, config, "all").collect() if x.sim >= 0.5}
    assert want and want == {(x.id1, x.id2): x.sim for x in D.compare(df, config, "blocked").collect() if x.sim >= 0.5}


def test_large_sets_meet_on_several_elements():
    """One common element of eight can't outweigh the others, one of one or two can."""
    assert [D._prefix([5.0] * n, lambda k: 5.0 * k)[1] for n in (1, 2, 4, 8)] == [1, 1, 2, 3]
    assert D._prefix([9.0, 1.0, 1.0, 1.0], lambda k: 1.0 * k)[1] == 1  # a heavy one does


def test_child_tables_are_classed_by_closure(spark, monkeypatch):
    from fusekit.operators import match as M
    from fusekit.operators.transform import Correspondence as C
    from fusekit.sources.catalog import SourceCatalog

    catalog = SourceCatalog(spark)
    for s in "abc":
        catalog.register(s, spark.createDataFrame([(1, "n")], "id long, name string"), "id")
        catalog.register(f"{s}_kids", spark.createDataFrame([(1, 1, "toy", 2.5), (2, 1, None, None)], f"no long, {s}_ref long, {s}_what string, {s}_cost double"), "no")
        catalog.relate(f"{s}_kids", f"{s}_ref", s, "id")
    found = {("a", "b"): [C(("a_what",), ("b_what",)), C(("a_ref",), ("b_ref",))], ("b", "c"): [C(("b_what",), ("c_what",)), C(("b_cost",), ("c_cost",))], ("a", "c"): []}
    monkeypatch.setattr(M, "match_children", lambda cat, x, y, **_: [M.ChildGroup(f"{x}_kids", f"{y}_kids", tuple(found[x, y]), 1.0)] if found[x, y] else [])
    classes = M.child_classes(catalog, ["a", "b", "c"])
    assert [[(m.table, m.reference, m.columns) for m in c] for c in classes] == [[
        ("a_kids", "a_ref", (("a_what", "a_what"),)), ("b_kids", "b_ref", (("a_what", "b_what"), ("b_cost", "b_cost"))), ("c_kids", "c_ref", (("a_what", "c_what"), ("b_cost", "c_cost"))),
    ]]
    rows = spark.createDataFrame([("a:1", "n"), ("c:1", "n"), ("b:2", "n")], "tuple_id string, name string")
    wide, names = M.with_child_sets(rows, catalog, classes)
    assert names == ["a_kids_a_what", "a_kids_b_cost"]
    assert {x.tuple_id: (x.a_kids_a_what, x.a_kids_b_cost) for x in wide.collect()} == {"a:1": (["toy"], []), "c:1": (["toy"], ["2.50"]), "b:2": (None, None)}


def test_lsh_finds_similar_documents(spark, sf_dir):
    """Of all pairs of whole texts with 80 % common runs of 24 characters, at least 90 % are led to each other."""
    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    sets = {i: {t[k : k + 24] for k in range(max(1, len(t) - 23))} for i, t in docs.items()}
    true = [(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    label = {i: i for i in docs}

    def find(x):
        while label[x] != x:
            x = label[x]
        return x

    for r in q.lsh_documents(spark, sf_dir).collect():
        label[find(int(r.id1))] = find(int(r.id2))
    assert true and sum(find(a) == find(b) for a, b in true) >= 0.9 * len(true)


def test_best_seeds_write_no_pairs_below_the_bound(spark, monkeypatch):
    """Records of different texts that share a frequent token made a written pair each; only those that reach the k-th score are kept."""
    rnd = random.Random(3)
    rows = [(i, f"n{rnd.randrange(9)} m{rnd.randrange(9)} p{i % 20}", rnd.randrange(40)) for i in range(400)]
    a = spark.createDataFrame(rows, "id long, t string, p int")
    b = spark.createDataFrame([(i + 1000, t if i % 3 else f"{t} x", p) for i, t, p in rows], "no long, t string, p int")
    made, real = {}, M.written
    monkeypatch.setattr(M, "written", lambda df, name: made.setdefault(name, real(df, name)) if name == "partial" else real(df, name))
    got = M.seed_candidates(a, b, "id", "no", 20).limit(20).collect()
    assert [r.score for r in got] == [1.0] * 20 and [r.id_b - r.id_a for r in got] == [1000] * 20
    assert made["partial"].count() <= 400


def test_best_seeds_are_those_of_all_pairs(spark):
    """Against brute force: few and many tokens, repeated ones, and bounds from near 1 down to none."""
    rnd = random.Random(8)
    for kinds, size, k in ((6, 4, 30), (40, 6, 30), (4, 2, 2000)):
        x, y = ([(i, " ".join(f"w{int(kinds * rnd.random() ** 2)}" for _ in range(rnd.randrange(1, size + 1)))) for i in range(70)] for _ in range(2))
        counts = [{i: {w: t.split().count(w) for w in t.split()} for i, t in rows} for rows in (x, y)]
        df = {}
        for tf in [*counts[0].values(), *counts[1].values()]:
            for w in tf:
                df[w] = df.get(w, 0) + 1
        sides = []
        for side in counts:
            raw = {i: {w: (1 + math.log(c)) * math.log(1 + 140 / df[w]) for w, c in tf.items()} for i, tf in side.items()}
            sides.append({i: {w: r / math.sqrt(sum(v * v for v in t.values())) for w, r in t.items()} for i, t in raw.items()})
        full = [(i, j, sum(v * q[w] for w, v in p.items() if w in q)) for i, p in sides[0].items() for j, q in sides[1].items() if p.keys() & q.keys()]
        want = sorted((s for _, _, s in full), reverse=True)[:k]
        score = {(i, j): s for i, j, s in full}
        a, b = (spark.createDataFrame(rows, "id long, t string") for rows in (x, y))
        got = M.seed_candidates(a, b, "id", "id", k).limit(k).collect()
        assert [r.score for r in got] == pytest.approx(want, abs=2e-6) and all(score[r.id_a, r.id_b] == pytest.approx(r.score, abs=2e-6) for r in got)
