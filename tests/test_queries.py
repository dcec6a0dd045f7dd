"""Every query with SQL, side by side with DuckDB on the small tables."""

import glob
import os

import duckdb
import pytest

from chronopane import registry

QUERIES, SQL = registry.queries(), registry.oracle_sql()
STREAMS = [n for n in SQL if n.startswith("s_")]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for p in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def same(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    con = duck.sql(SQL[name])
    columns = sorted(con.columns)
    assert sorted(df.columns) == columns
    got = sorted(repr(tuple(r[c] for c in columns)) for r in df.collect())
    at = [con.columns.index(c) for c in columns]
    assert got == sorted(repr(tuple(r[i] for i in at)) for r in con.fetchall())


@pytest.mark.parametrize("name", [n for n in SQL if n not in STREAMS])
def test_query(spark, sf, duck, name):
    same(spark, sf, duck, name)


@pytest.mark.parametrize("name", STREAMS)
def test_stream(spark, sf, duck, name):
    same(spark, sf, duck, name)


def test_names():
    assert set(SQL) <= set(QUERIES) and len(QUERIES) > 100
