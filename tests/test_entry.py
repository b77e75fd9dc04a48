"""Every registered query of the library gives what its SQL gives, on the smallest tables."""

import math
import os

import duckdb
import pytest

import __spark_entry__ as driver
from splitforge import registry


def _value(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return "null"
    return repr(v) if isinstance(v, float) else str(v)


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for name in os.listdir(sf):
        c.execute(f"create view {name[:-8]} as select * from read_parquet('{sf}/{name}')")
    return c


@pytest.mark.parametrize("name", sorted(registry.QUERIES))
def test_query(spark, sf, duck, name):
    df = driver.queries()[name](spark, sf)
    columns = sorted(df.columns)
    got = sorted(tuple(_value(r[c]) for c in columns) for r in df.collect())
    if name not in registry.ORACLES:
        assert got
        return
    found = duck.execute(registry.ORACLES[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    assert got == sorted(tuple(_value(r[k]) for k in at) for r in found.fetchall())


def test_entry(spark):
    assert driver.entry(spark).first().l_suppkey == 3


def test_approximate_distinct(spark, sf):
    exact = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey").distinct().count()
    assert driver.queries()["q_approx_distinct"](spark, sf).first().n == pytest.approx(exact, rel=0.05)
