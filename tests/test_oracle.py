"""Queries against their SQL on the smallest tables: same columns, same rows in any order."""

import decimal
import math

import duckdb
import pytest

import __spark_entry__ as entry
from formharvest.session import TABLES

SLOW = {"w12_sites"}
NAMES = sorted(n for n in entry.oracle_sql() if not n.startswith("op") and n != "pipeline")


def norm(v):
    if isinstance(v, (float, decimal.Decimal)):
        return "nan" if math.isnan(v) else f"{float(v):.6f}".replace("-0.000000", "0.000000")
    if isinstance(v, (list, tuple)):
        return tuple(norm(x) for x in v)
    return v


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, sf, duck, name):
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr)
    res = duck.execute(entry.oracle_sql()[name])
    found = [x[0] for x in res.description]
    assert sorted(found) == cols
    want = sorted((tuple(norm(r[found.index(c)]) for c in cols) for r in res.fetchall()), key=repr)
    assert got == want


def test_entry(spark):
    assert entry.entry(spark).count() == 3
