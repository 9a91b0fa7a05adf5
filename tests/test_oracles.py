"""Every query that has an SQL twin gives its rows, on the smallest tables."""

import math
import os

import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry
from tokenblocks.queries import QUERIES, SQL


def rows(df):
    df = df[sorted(df.columns)]
    cell = lambda x: "NULL" if x is None or x is pd.NA or x is not x or (isinstance(x, float) and math.isnan(x)) else repr(float(x)) if isinstance(x, (int, float, bool)) or hasattr(x, "dtype") else str(x)
    return list(df.columns), sorted(tuple(cell(x) for x in r) for r in df.itertuples(index=False))


@pytest.fixture(scope="module")
def db(small):
    con = duckdb.connect()
    con.execute("set timezone='UTC'")
    for f in os.listdir(small):
        con.execute(f"create view {f.removesuffix('.parquet')} as select * from '{small}/{f}'")
    return con


@pytest.mark.parametrize("name", sorted(SQL))
def test_twin(spark, small, db, name):
    assert rows(QUERIES[name](spark, small).toPandas()) == rows(db.execute(SQL[name]).df())


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_rows_only(spark, small, name):
    assert QUERIES[name](spark, small).count() > 0


def test_entry(spark):
    assert entry.entry(spark).count() == 11
    assert set(entry.oracle_sql()) <= set(entry.queries())
