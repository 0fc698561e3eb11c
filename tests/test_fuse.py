import pytest
from pyspark.sql import functions as F

from fusekit.operators import fuse as X
from fusekit.operators import resolve as R
from fusekit.operators import transform as T
from fusekit.plans.statement import StatementError, fuse_sql, parse
from fusekit.sources.catalog import SourceCatalog

ROWS = [
    (1, None, 1.0, "2020-01-01", "a", 0), (1, "x", 2.0, "2021-01-01", "b", 1), (1, "y", None, "2019-01-01", "c", 2),
    (2, None, None, None, "a", 0), (2, None, None, None, "b", 1),
    (3, "bb", 5.0, "2020-01-01", "a", 0), (3, "aa", 4.0, "2020-01-01", "b", 1), (3, "aa", 4.0, None, "b", 1), (3, "bb", 3.0, None, "c", 2),
    (None, "n", 1.0, None, "a", 0), (None, "n", 1.0, None, "b", 1),
]


@pytest.fixture()
def rows(spark):
    named = [(*r, f"{r[4]}:{i}") for i, r in enumerate(ROWS)]
    return spark.createDataFrame(named, "g int, v string, n double, ts string, source_id string, source_ord int, tuple_id string").withColumn("ts", F.to_timestamp("ts"))


@pytest.mark.parametrize(
    "how, want",
    [(R.First(), {1: None, 2: None, 3: "bb"}), (R.Last(), {1: "y", 2: None, 3: "bb"}), (R.Coalesce(), {1: "x", 2: None, 3: "bb"}), (R.Vote(), {1: "x", 2: None, 3: "aa"}), (R.Vote("order"), {1: "x", 2: None, 3: "bb"}),
     (R.Vote("recent", "ts"), {1: "x", 2: None, 3: "aa"}), (R.Group(), {1: ["x", "y"], 2: [], 3: ["aa", "bb"]}), (R.Choose("c"), {1: "y", 2: None, 3: "bb"}), (R.Choose("nobody"), {1: None, 2: None, 3: None}),
     (R.MostRecent("ts"), {1: "x", 2: None, 3: "bb"}), (R.ByAttr("n"), {1: "x", 2: None, 3: "bb"}), (R.ByAttr("n", "max"), {1: "x", 2: None, 3: "bb"}), (R.Shortest(), {1: "x", 2: None, 3: "aa"}),
     (R.Longest(), {1: "x", 2: None, 3: "aa"}), (R.Trust(["c", "b"]), {1: "y", 2: None, 3: "bb"}), (R.Max(), {1: "y", 2: None, 3: "bb"}), (R.Count(), {1: 2, 2: 0, 3: 4})],
)
def test_resolution_functions(rows, how, want):
    got = X.fuse(rows.filter("g IS NOT NULL"), "g", {"v": how}, columns=[]).collect()
    assert {r.g: r.v for r in got} == want


def test_null_keys_stay_apart(rows):
    assert X.fuse(rows, "g").filter("g IS NULL").count() == 2
    assert X.fuse(rows, "g", null_keys="group").filter("g IS NULL").count() == 1


def test_annotation(rows):
    got = {r.g: r for r in X.fuse(rows.filter("g IS NOT NULL"), "g", {"v": R.Coalesce()}, columns=[], annotate=True).collect()}
    assert [got[g].v_kind for g in (1, 2, 3)] == ["contradiction", "empty", "contradiction"]
    assert [(x.source, x.value) for x in got[1].v_lineage] == [("a", None), ("b", "x"), ("c", "y")]


def test_subsumption(spark):
    rows = [(1, "a", "b", "c"), (1, "a", None, "c"), (1, "a", None, None), (1, None, None, None), (1, "a", "b", "c"), (2, "a", None, "x"), (2, None, "b", "x"), (3, None, None, None)]
    df = spark.createDataFrame([(*r, f"t{i}", "s", 0) for i, r in enumerate(rows)], "g int, a string, b string, c string, tuple_id string, source_id string, source_ord int")
    flags = {r.tuple_id: r.is_subsumed for r in X.flag_subsumed(df, ["g"]).collect()}
    assert [flags[f"t{i}"] for i in range(8)] == [False, True, True, True, False, False, False, False]
    assert X.fuse(df, "g", {"n": ("a", R.Count())}, columns=[], subsumption=True).filter("g = 1").first().n == 2


def test_possible_worlds_are_refused_beyond_the_limit(rows):
    with pytest.raises(ValueError, match="possible worlds"):
        X.possible_worlds(rows, "g", ["v", "n"], max_worlds=1)


def test_union_types(spark):
    a = spark.createDataFrame([(1, 5, "x")], "k int, v int, extra string")
    b = spark.createDataFrame([(2, "five", 1.5)], "k bigint, v string, other double")
    got = T.outer_union(a, b)
    assert dict(got.dtypes) == {"k": "bigint", "v": "string", "extra": "string", "other": "double"} and got.count() == 2
    renamed = T.rename_to(b, [T.Correspondence(("k",), ("k",))], "src", ["k", "v"])
    assert renamed.columns == ["k", "src__v", "other"]


@pytest.fixture()
def roster(spark):
    catalog = SourceCatalog(spark)
    catalog.register("roster_1", spark.createDataFrame([("Ann", 21, "Low St"), ("Bob", 30, None), ("Eve", 44, "End")], "name string, age int, address string"), "name")
    catalog.register("roster_2", spark.createDataFrame([("Ann", 22, "Hill St"), ("Bob", 29, "Quay"), ("Zoe", 25, "Mill")], "name string, age int, address string"), "name")
    return catalog


def test_statement(spark, roster):
    got = fuse_sql(spark, "select name, RESOLVE(age, max), resolve(address, choose(roster_1)) AS home FUSE FROM roster_1, roster_2 FUSE BY (name) HAVING age > 21 ORDER BY age DESC LIMIT 3", roster)
    assert [tuple(r) for r in got.collect()] == [("Eve", 44, "End"), ("Bob", 30, None), ("Zoe", 25, None)]
    star = fuse_sql(spark, "SELECT * FUSE FROM roster_1, roster_2 WHERE age < 40 FUSE BY (name)", roster)
    assert sorted(map(tuple, star.collect())) == [("Ann", 21, "Low St"), ("Bob", 30, "Quay"), ("Zoe", 25, "Mill")]
    assert fuse_sql(spark, "SELECT count(*) AS n FROM {roster_1}", roster).first().n == 3


@pytest.mark.parametrize("text", ["SELECT a FUSE FROM", "SELECT FUSE FROM a", "SELECT a FUSE FROM b FUSE BY x", "SELECT a ; FUSE FROM b", "SELECT RESOLVE(a FUSE FROM b"])
def test_statement_errors(text):
    with pytest.raises(StatementError):
        parse(text)


def test_unknown_names(spark, roster):
    for text in ("SELECT nothing FUSE FROM roster_1 FUSE BY (name)", "SELECT name FUSE FROM roster_1 FUSE BY (nothing)", "SELECT name, RESOLVE(age, nofunction) FUSE FROM roster_1 FUSE BY (name)"):
        with pytest.raises(ValueError, match="known"):
            fuse_sql(spark, text, roster)
