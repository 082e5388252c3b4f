"""Registered queries against their SQL on the smallest tables."""

from __future__ import annotations

import glob
import os

import duckdb
import pytest

import __spark_entry__ as entry

NAMES = sorted(set(entry.cube_queries.QUERIES) & set(entry.cube_queries.ORACLES))


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    c.sql("SET TimeZone = 'UTC'")
    for f in glob.glob(f"{sf}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


def shown(df):
    cell = lambda v: None if v is None or v != v else round(float(v), 6) + 0.0 if isinstance(v, float) else str(v)
    return sorted(map(repr, df[sorted(df.columns)].map(cell).itertuples(index=False, name=None)))


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_its_sql(spark, sf, con, name):
    assert shown(entry.queries()[name](spark, sf).toPandas()) == shown(con.sql(entry.oracle_sql()[name]).df())


def test_entry_runs(spark):
    assert entry.entry(spark).count() > 0
