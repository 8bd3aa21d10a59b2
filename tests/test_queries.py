"""Every core query with SQL, against DuckDB on the smallest tables; the others run and give rows."""

import pytest

from twigmine.plans import queries, relational
from twigmine.streaming import streams

from oracle import connect, rows_of, rows_of_sql

ALL = queries.QUERIES | relational.QUERIES | streams.QUERIES
SQL = queries.SQL | relational.SQL | streams.SQL


@pytest.fixture(scope="module")
def duck(small):
    return connect(small)


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_sql(spark, small, duck, name):
    assert rows_of(ALL[name](spark, small)) == rows_of_sql(duck, SQL[name])


@pytest.mark.parametrize("name", sorted(set(ALL) - set(SQL)))
def test_gives_rows(spark, small, name):
    assert ALL[name](spark, small).count() > 0


def test_entry_has_all():
    import __spark_entry__ as e

    assert set(ALL) <= set(e.queries()) and set(SQL) <= set(e.oracle_sql())
    assert set(e.oracle_sql()) <= set(e.queries())
