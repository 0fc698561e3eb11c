import pytest

from fusekit import queries as q
from tests.oracles import assert_equal

SLOW: set[str] = set()


@pytest.mark.parametrize("name", sorted(q.ORACLES))
def test_equals_sql(spark, sf_dir, name):
    assert_equal(q.QUERIES[name](spark, sf_dir), sf_dir, q.ORACLES[name])


@pytest.mark.parametrize("name", sorted(set(q.QUERIES) - set(q.ORACLES) - SLOW))
def test_has_rows(spark, sf_dir, name):
    assert q.QUERIES[name](spark, sf_dir).count() > 0


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
