"""Every query of the library that SQL can express, next to DuckDB on the smallest tables."""

import pytest
from compare import connect, differences

from panelgroup.queries import ORACLE_SQL, QUERIES


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_same_rows_as_sql(spark, sf, con, name):
    assert differences(QUERIES[name], ORACLE_SQL[name], spark, sf, con) == []


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())
