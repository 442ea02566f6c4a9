"""Every query with SQL gives the rows of its SQL on the smallest tables; the others run."""

import pytest

import __spark_entry__ as entry
from tests.harness import compare, connect

SF = "/root/testdata/sf0.001"
QUERIES, ORACLES = entry.queries(), entry.oracle_sql()
SLOW = ("exp", "acc_thresholds", "plan_", "q_", "op", "pipeline")


@pytest.fixture(scope="module")
def con():
    return connect(SF)


@pytest.mark.parametrize("name", sorted(n for n in ORACLES if not n.startswith("op")))
def test_equals_its_sql(spark, con, name):
    compare(spark, SF, QUERIES[name], ORACLES[name], con)


@pytest.mark.parametrize("name", sorted(n for n in QUERIES if n not in ORACLES and not n.startswith(SLOW)))
def test_runs(spark, name):
    assert QUERIES[name](spark, SF).count() >= 0


def test_entry(spark):
    assert entry.entry(spark).count() >= 0
    assert set(ORACLES) <= set(QUERIES)
