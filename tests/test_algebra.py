import random

import pytest

from fusekit import queries as q
from fusekit.operators import resolve as R
from fusekit.plans import algebra as A

P = A.Predicate
A_B = A.Union((q._scan("crm_a"), q._scan("crm_b")))


def fused(*resolve, by=("name",), child=A_B):
    return A.Fuse(child, by, tuple((c, c, h) for c, h in resolve))


def rows(df):
    return sorted(map(str, df.select(*sorted(df.columns)).collect()))


@pytest.mark.parametrize(
    "node",
    [q.view_plan(), A.Select(fused(("balance", R.Max())), P("balance", ">", 9000)), A.Select(fused(("balance", R.Min())), P("balance", ">", 0)), A.Select(fused(("balance", R.Max()), ("segment", R.Vote())), P("segment", "=", "BUILDING")),
     A.Select(fused(("segment", R.Choose("crm_b"))), P("segment", "=", "BUILDING")), A.Select(fused(("segment", R.Coalesce()), ("balance", R.Max())), P("segment", "=", "BUILDING")), A.Select(fused(("balance", R.Max())), P("name", ">", "m"))],
)
def test_every_equivalent_plan_gives_the_same_rows(spark, sf_dir, node):
    frames = q._frames(spark, sf_dir)
    plans = A.closure(node)
    assert len(plans) > 1
    want = rows(A.lower(node, frames))
    for plan in plans if len(plans) <= 20 else random.Random(1).sample(plans, 20):
        assert rows(A.lower(plan, frames)) == want, A.explain_fusion(plan)


def test_chosen_plan_is_cheaper_and_makes_fewer_rows(spark, sf_dir):
    frames = q._frames(spark, sf_dir)
    stats = A.Stats.measure(frames, exact=True)
    best = A.choose(q.view_plan(), stats)
    assert A.tuple_cost(best, stats)[1] < A.tuple_cost(q.view_plan(), stats)[1]
    assert sum(A.measure_cardinalities(best, frames).values()) < sum(A.measure_cardinalities(q.view_plan(), frames).values())


@pytest.mark.parametrize(
    "rule, node",
    [
        (A.monotone_selection, A.Select(fused(("balance", R.Max()), ("nation", R.Min())), P("balance", ">", 1))),
        (A.monotone_selection, A.Select(fused(("balance", R.Max()), ("segment", R.Vote())), P("balance", ">", 1))),
        (A.monotone_selection, A.Select(fused(("balance", R.Sum())), P("balance", ">", 1))),
        (A.monotone_selection, A.Select(fused(("balance", R.Min())), P("balance", ">", 1))),
        (A.monotone_selection, A.Select(fused(("balance", R.Coalesce())), P("balance", "=", 1))),
        (A.key_selection, A.Select(fused(("balance", R.Max()), by=("object_id",)), P("object_id", "=", "x"))),
        (A.group_reduction, A.Select(fused(("segment", R.Coalesce())), P("segment", "IS", None))),
        (A.fusion_below_join, A.Fuse(A.Join(A_B, A.Scan("addr", (), ("name", "street")), ("name",)), ("name",), (("balance", "balance", R.Sum()),))),
        (A.source_pruning, A.Select(fused(("segment", R.Choose("crm_b"))), P("name", ">", "m"))),
        (A.partial_fusion, fused(("segment", R.Vote()))),
        (A.identity_fusion, fused(("balance", R.Max()))),
    ],
)
def test_rules_that_must_not_fire(rule, node):
    assert rule(node) is None


def random_frames(spark, seed):
    rnd = random.Random(seed)
    pick = lambda *values: rnd.choice(values)
    frames = {}
    for o, alias in enumerate(("s", "t")):
        rows = [(f"{alias}:{i}", alias, o, pick("a", "b", "c", "O'Brien", None), pick(None, 1, 5, 10, 20), pick(None, "x", "y")) for i in range(rnd.randrange(1, 9))]
        frames[alias] = spark.createDataFrame(rows, "tuple_id string, source_id string, source_ord int, name string, amount int, kind string")
    keys = [k for k in ("a", "b", "c", "O'Brien") if rnd.random() < 0.8]
    frames["clean"] = spark.createDataFrame([(k, pick("r1", None), pick(1, 2, None)) for k in keys], "name string, street string, rank int")
    frames["loose"] = spark.createDataFrame([(k, rnd.randrange(2)) for k in keys * 2], "name string, rank int")
    return frames


ST = A.Union(tuple(A.Scan(x, (), ("name", "amount", "kind")) for x in "st"))
CLEAN = A.Join(ST, A.Scan("clean", ("name",), ("name", "street", "rank")), ("name",))
LOOSE = A.Join(ST, A.Scan("loose", (), ("name", "rank")), ("name",))
EVERY = [R.Max(), R.Min(), R.Sum(), R.Count(), R.Avg(), R.Median(), R.Group(), R.First(), R.Last(), R.Coalesce(), R.Vote(), R.Choose("s"), R.Choose("t"), R.Trust(["t", "s"]), R.WeightedVote({"s": 2.0}), R.Shortest(), R.Longest()]
WHERE = [P("name", "=", "O'Brien"), P("name", "IS", None), P("v", ">", 4), P("v", "<", 6), P("v", "=", 5), P("v", ">=", 5), P("v", "<=", 5), P("v", "IS", None)]


@pytest.mark.parametrize("seed", range(25))
def test_all_plans_agree_on_random_tables(spark, seed):
    """Null keys, null values, joins with clean and with repeating partners, every function on both sides."""
    rnd = random.Random(seed)
    frames, child = random_frames(spark, seed), rnd.choice([ST, CLEAN, CLEAN, LOOSE])
    resolve = [("v", "amount", rnd.choice(EVERY))] if rnd.random() < 0.5 else [("amount", "amount", rnd.choice(EVERY))]
    if rnd.random() < 0.6:
        resolve.append(("kind", "kind", rnd.choice(EVERY[7:] + EVERY[:2])))
    if child is not ST and rnd.random() < 0.7:
        resolve.append(("rank", "rank", rnd.choice(EVERY)))
    if child is CLEAN and rnd.random() < 0.5:
        resolve.append(("street", "street", rnd.choice([R.Coalesce(), R.Max(), R.Choose("s"), R.Group()])))
    flagged = A.Flag(child, ("name",)) if child is ST and rnd.random() < 0.4 else child
    node = A.Fuse(flagged, ("name",), tuple(resolve))
    p = rnd.choice(WHERE)
    p = P(resolve[0][0], p.op, p.value) if p.column == "v" else p
    if not (p.column != "name" and resolve[0][2].name == "group"):  # a list has no order
        node = A.Select(node, p)
    want = rows(A.lower(node, frames))
    plans = A.closure(node)
    for plan in rnd.sample(plans, min(len(plans), 12)):
        assert rows(A.lower(plan, frames)) == want, A.explain_fusion(plan)
    assert rows(A.lower(A.choose(node, A.Stats.estimate(frames)), frames)) == want


def test_counts_and_lists_of_a_partner_stay_above_the_join(spark):
    frames = random_frames(spark, 5)
    for how in (R.Sum(), R.Count(), R.Group(), R.Choose("s"), R.Avg()):
        assert A.fusion_below_join(A.Fuse(CLEAN, ("name",), (("rank", "rank", how),))) is None
    for how in (R.Max(), R.Vote(), R.Coalesce(), R.Last()):
        pushed = A.fusion_below_join(A.Fuse(CLEAN, ("name",), (("rank", "rank", how), ("amount", "amount", R.Sum()))))
        assert isinstance(pushed, A.Project) and A.outputs(pushed) == {"name", "rank", "amount"} == set(A.lower(pushed, frames).columns)


def test_constants_are_not_read_as_sql(spark):
    df = spark.createDataFrame([("O'Brien", 1), ("a\\b", 2), (None, 3)], "`k``x` string, n int")
    for value, n in (("O'Brien", 1), ("a\\b", 2)):
        p = P("k`x", "=", value)
        assert [r.n for r in df.filter(p.condition()).collect()] == [n] == [r.n for r in df.filter(p.sql()).collect()]
    assert df.filter(P("k`x", "IS", None).condition()).count() == 1


def test_types_keep_selections_above_the_union(spark):
    node = A.Select(A.Union((A.Scan("s", (), ("name",), ("string",)), A.Scan("t", (), ("name",), ("int",)))), P("name", ">", "1"))
    assert A.selection_below_union(node) is None
    assert A.selection_below_union(A.Select(A.Union((A.Scan("s", (), ("name",)), A.Scan("t", (), ("other",)))), P("name", ">", "1"))) is None
