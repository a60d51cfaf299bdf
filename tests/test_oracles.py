"""Queries against DuckDB on the smallest tables."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as entry
from tristream.plans import catalog

SF = "/root/testdata/sf0.001"
SLOW = {"dataset_summary", "sample_merge", "stream_session"}
KEYS = sorted(set(catalog.oracle_sql()) - SLOW)


def norm(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return None
    if hasattr(v, "tolist"):
        v = v.tolist()
    return float(f"{float(v):.9g}") if isinstance(v, float) or type(v).__name__ == "Decimal" else v


@pytest.fixture(scope="module")
def con():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"create view {f.removesuffix('.parquet')} as select * from '{SF}/{f}'")
    return con


@pytest.mark.parametrize("key", KEYS)
def test_oracle(spark, con, key):
    df = catalog.queries()[key](spark, SF)
    columns = sorted(df.columns)
    got = sorted((tuple(norm(r[c]) for c in columns) for r in df.collect()), key=repr)
    r = con.execute(catalog.oracle_sql()[key])
    names = [d[0] for d in r.description]
    assert sorted(names) == columns
    want = sorted((tuple(norm(dict(zip(names, row, strict=True))[c]) for c in columns) for row in r.fetchall()), key=repr)
    assert got == want


def test_entry(spark):
    assert entry.entry(spark).count() == 1
    assert set(entry.oracle_sql()) <= set(entry.queries())
