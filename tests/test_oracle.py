"""Every query with SQL of its own, against DuckDB on the smallest tables; the others run and give rows."""

import pytest

from nearspark.plans import queries as own

from .conftest import rows_of


@pytest.mark.parametrize("name", sorted(own.SQL))
def test_same_as_sql(spark, sf, duck, name):
    got, want = own.QUERIES[name](spark, sf).toPandas(), duck.execute(own.SQL[name]).df()
    columns = sorted(got.columns)
    assert sorted(want.columns) == columns
    assert rows_of(got, columns) == rows_of(want, columns)


@pytest.mark.parametrize("name", sorted(set(own.QUERIES) - set(own.SQL)))
def test_runs(spark, sf, name):
    assert own.QUERIES[name](spark, sf).count() > 0


def test_entry_without_llm(monkeypatch):
    import __spark_entry__ as entry

    monkeypatch.setattr(entry, "_llm", None)
    assert set(entry.queries()) == set(own.QUERIES)
    assert set(entry.oracle_sql()) == set(own.SQL)
