"""Every query with a SQL twin, side by side on the smallest tables."""

import pytest

import __spark_entry__ as entry
from tests.oracle_compare import compare, connection

SF = "/root/testdata/sf0.001"
SQL = entry.oracle_sql()


@pytest.fixture(scope="module")
def con():
    return connection(SF)


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, con, name):
    compare(spark, con, SF, entry.queries()[name], SQL[name])


def test_entry(spark):
    assert entry.entry(spark).count() == 3
