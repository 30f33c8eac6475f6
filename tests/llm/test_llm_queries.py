"""The queries of the operators against their SQL on the smallest tables; the others give a row for each row of their table."""

import pytest

from nearspark.llm import queries as Q

from ..conftest import rows_of


@pytest.mark.parametrize("name", sorted(Q.SQL))
def test_same_as_sql(spark, sf, duck, name):
    got, want = Q.QUERIES[name](spark, sf).toPandas(), duck.execute(Q.SQL[name]).df()
    columns = sorted(got.columns)
    assert sorted(want.columns) == columns and rows_of(got, columns) == rows_of(want, columns)


@pytest.mark.parametrize("name", sorted(set(Q.QUERIES) - set(Q.SQL) - {"op6_packing"}))
def test_every_row(spark, sf, name):
    source = "pages" if name == "op4_main_text" else "documents"
    assert Q.QUERIES[name](spark, sf).count() == spark.read.parquet(f"{sf}/{source}.parquet").count()


def test_all_eleven(spark):
    import __spark_entry__ as entry

    names = entry.queries()
    assert "pipeline" in names and all(any(q.startswith(f"op{n}_") for q in names) for n in range(1, 11))
