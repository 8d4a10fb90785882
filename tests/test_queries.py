"""Every registered query of the library beside its SQL; rows-only queries have rows."""

import pytest

from oracle import compare
from relayout import queries

ALL, SQL = queries.queries(), queries.oracle_sql()


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, data, name):
    compare(spark, data, ALL[name], SQL[name])


@pytest.mark.parametrize("name", sorted(set(ALL) - set(SQL)))
def test_query_has_rows(spark, data, name):
    assert ALL[name](spark, data).count() > 0


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["vid", "fid", "val"]
    assert set(e.oracle_sql()) <= set(e.queries())
