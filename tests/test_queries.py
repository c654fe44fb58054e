"""Every registered query of the engine against its SQL in DuckDB, on the smallest tables."""

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry
from ptree_spark.operators import surroundings, workloads
from ptree_spark.streaming import queries as streams

ALL = {**workloads.Q, **surroundings.Q, **streams.Q}
SQL = {**workloads.SQL, **surroundings.SQL, **streams.SQL}


@pytest.fixture(scope="session")
def tables(sf):
    con = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM read_parquet('{p}')")
    return con


def rows(frame, columns):
    return sorted(map(repr, frame[columns].astype(object).where(frame[columns].notna(), None).itertuples(index=False, name=None)))


@pytest.mark.parametrize("name", sorted(ALL))
def test_query(spark, sf, tables, name):
    got = ALL[name](spark, sf).toPandas()
    if name not in SQL:
        assert len(got)
        return
    want = tables.execute(SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got, sorted(got.columns)) == rows(want, sorted(got.columns))


def test_entry(spark):
    assert entry.entry(spark).columns == ["n"]
    assert set(SQL) <= set(ALL) <= set(entry.queries()) and set(SQL) <= set(entry.oracle_sql())
