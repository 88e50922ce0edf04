"""Every registered query of the graph engine against its SQL on the smallest tables."""

import pytest

from foldgraph import registry

from .conftest import oracle_rows, rows_of

QUERIES, SQL = registry.queries(), registry.oracle_sql()


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(name, spark, sf, database):
    df = QUERIES[name](spark, sf)
    columns, expected = oracle_rows(database, SQL[name])
    assert sorted(df.columns) == columns
    assert rows_of(df) == expected


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_has_rows(name, spark, sf):
    assert QUERIES[name](spark, sf).count() > 0
