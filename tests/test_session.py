import pytest

from fusekit import queries as q
from fusekit import session as facts
from fusekit.operators.resolve import Max
from fusekit.plans.session import FusionSession
from fusekit.plans.statement import fuse_sql


def test_without_edits_both_modes_agree(spark, sf_dir):
    catalog = q.crm_catalog(spark, sf_dir, same_names=False)
    session = FusionSession(catalog, ["crm_a", "crm_b"])
    names = ["object_id", "name", "nation", "balance", "segment"]
    got = session.fuse({"balance": Max()}, annotate=False).select(*names)
    want = fuse_sql(spark, "SELECT name, nation, RESOLVE(balance, max), segment FUSE FROM crm_a, crm_b FUSE BY OBJECT", catalog).select(*names)
    assert sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    assert set(session.correspondences) == {"crm_b"} and session.classified.filter("class = 'sure'").count() > 0


def test_each_table_gives_freed_memory_back(spark, monkeypatch):
    calls = []
    monkeypatch.setattr(facts, "trim", lambda s: calls.append(s))
    assert facts.written(spark.range(3), "three").count() == 3 and calls == [spark]


def test_memory_is_given_back_or_left(spark):
    assert facts.trim(spark) in (True, False)


@pytest.mark.parametrize("name, tables", [("review_queue", 1), ("review_applied", 2)])
def test_pairs_are_compared_once(spark, sf_dir, name, tables):
    """What follows the comparison reads its table, not the rows again."""
    assert q.QUERIES[name](spark, sf_dir)._jdf.queryExecution().analyzed().collectLeaves().size() == tables
