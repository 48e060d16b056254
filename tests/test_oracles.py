"""Every workload with SQL, against DuckDB on the smallest tables; those without must run."""

import pytest

from corpuslab import plans
from tests.oracle import compare, connect

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    return connect(SF)


@pytest.mark.parametrize("name", sorted(plans.ORACLE_SQL))
def test_against_sql(spark, con, name):
    assert compare(plans.QUERIES[name](spark, SF), con, plans.ORACLE_SQL[name]) == ""


@pytest.mark.parametrize("name", sorted(set(plans.QUERIES) - set(plans.ORACLE_SQL)))
def test_runs(spark, name):
    assert plans.QUERIES[name](spark, SF).count() > 0


def test_sql_is_for_queries():
    assert set(plans.ORACLE_SQL) <= set(plans.QUERIES)
