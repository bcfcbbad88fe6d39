"""Columns and laws of the operators' results against DuckDB."""

import duckdb
import pytest

from gridrounds.llm import contracts


@pytest.mark.parametrize("name", list(contracts.ORACLES))
def test_against_sql(spark, sf, name):
    df = contracts.queries()[name](spark, sf)
    duck = duckdb.connect()
    duck.execute(f"create view documents as select * from '{sf}/documents.parquet'")
    found = duck.sql(contracts.ORACLES[name])
    assert sorted(df.columns) == sorted(found.columns)
    names = sorted(df.columns)
    ours, theirs = [tuple(r) for r in df.collect()], found.fetchall()
    pick = lambda rows, columns: sorted((tuple(r[columns.index(n)] for n in names) for r in rows), key=repr)
    assert pick(ours, df.columns) == pick(theirs, found.columns)
