"""Every registered query with SQL is run on the smallest tables and compared with it."""

import pytest

import __spark_entry__ as entry
from tests.conftest import SF
from tests.harness import spark_rows, sql_rows, views

OWN = [n for n in entry.queries() if not n.startswith("op") and n != "pipeline"]


@pytest.fixture(scope="module")
def con():
    return views(SF)


@pytest.mark.parametrize("name", OWN)
def test_query(spark, con, name):
    found = spark_rows(entry.queries()[name](spark, SF))
    if name in entry.oracle_sql():
        assert found == sql_rows(con, entry.oracle_sql()[name])


def test_entry(spark):
    assert entry.entry(spark).count() > 0
