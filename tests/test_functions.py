"""Keys, ranges, overlap classes and page directories against brute force."""

import bisect
import datetime
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from pyspark.sql import types as T

from splitforge.functions.directory import PageDirectory, expected_height
from splitforge.functions.keys import key_type, key_value, order_key
from splitforge.functions.overlap import CLASSES, classify, classify_range
from splitforge.functions.ranges import KeyRange, union
from splitforge.operators.index import walk_footers

FIXED = [
    (KeyRange(5, 10), "none"), (KeyRange(5, 10, True, True), "right"), (KeyRange(10, 10, True, True), "point"), (KeyRange(12, 12), "none"),
    (KeyRange(12, 18), "full"), (KeyRange(10, 20, True, True), "full"), (KeyRange(15, 25), "left"), (KeyRange(20, 30), "left"),
    (KeyRange(5, 15), "right"), (KeyRange(5, 20, True, True), "right"), (KeyRange(5, 25), "span"), (KeyRange(21, 30), "none"),
    (KeyRange(10, 21), "left"), (KeyRange(25, 22), "none"),
]


@pytest.mark.parametrize(("r", "label"), FIXED)
def test_overlap_classes(r, label):
    assert classify(r, 10, 20) == label
    assert classify(r, None, None) == "none"


def test_overlap_columns_agree(spark):
    rows = spark.createDataFrame([(10, 20), (1, 4), (None, None)], "first long, last long")
    for r, _ in FIXED + [(KeyRange(), ""), (KeyRange(None, 15), ""), (KeyRange(15, None), "")]:
        got = rows.select("first", "last", classify_range(r, F.col("first"), F.col("last"), "long").alias("c")).collect()
        assert [x.c for x in got] == [classify(r, x.first, x.last) for x in got]


@settings(max_examples=300, deadline=None)
@given(st.lists(st.integers(0, 12), min_size=1, max_size=12), st.integers(-1, 13), st.integers(-1, 13), st.booleans(), st.booleans(), st.integers(1, 4), st.integers(2, 4))
def test_every_class_finds_all_rows(keys, lo, hi, lo_closed, hi_closed, page, fanout):
    keys = sorted(keys)
    r = KeyRange(lo, hi, lo_closed, hi_closed)
    label = classify(r, keys[0], keys[-1])
    assert label in CLASSES
    want = [k for k in keys if r.holds(k)]
    if label == "none":
        assert not want
        return
    start = PageDirectory.build(keys, page, fanout).lookup(lo, keys) if label in ("point", "full", "left") else 0
    got = []
    for k in keys[start:]:
        if k > hi or (k == hi and not hi_closed):
            break
        if r.holds(k):
            got.append(k)
    assert got == want


def test_directory_of_the_worked_example():
    keys = [1, 3, 3, 3, 3, 5, 8, 8, 9]
    d = PageDirectory.build(keys, 2, 2)
    assert d.levels[0] == (1, 3, 3, 8, 9)
    assert d.row_starts == (0, 2, 4, 6, 8)
    assert [d.lookup(k, keys) for k in (0, 1, 3, 4, 5, 8, 9, 10)] == [0, 0, 1, 5, 5, 6, 8, 9]
    assert d.height == expected_height(9, 2, 2) == 3


def test_directory_is_a_lower_bound():
    rng = random.Random(1)
    for _ in range(200):
        keys = sorted(rng.choices(range(30), k=rng.randint(0, 60)))
        d = PageDirectory.build(keys, rng.randint(1, 9), rng.randint(2, 5))
        for k in range(-1, 32):
            assert d.lookup(k, keys) == bisect.bisect_left(keys, k)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(st.one_of(st.none(), st.integers(0, 9)), st.one_of(st.none(), st.integers(0, 9)), st.booleans(), st.booleans()), max_size=5))
def test_union_holds_the_same_keys(parts):
    ranges = [KeyRange(*p) for p in parts]
    merged = union(ranges)
    for k in range(-1, 11):
        assert any(r.holds(k) and not r.empty for r in ranges) == any(r.holds(k) for r in merged)
        assert sum(r.holds(k) for r in merged) <= 1


def test_prefix_ranges():
    r = KeyRange.prefix("ab")
    assert r.holds("ab") and r.holds("abz") and not r.holds("ac") and not r.holds("aa")
    assert KeyRange.prefix(chr(0x10FFFF)).hi is None


def test_keys_of_all_types(spark):
    when = datetime.datetime(1969, 12, 31, 23, 59, 59, 5)
    schema = "a int, b double, c date, d timestamp_ntz, e decimal(10,2), f string"
    import decimal

    row = (5, -0.0, datetime.date(1960, 1, 2), when, decimal.Decimal("-3.25"), "ñ")
    df = spark.createDataFrame([row], schema)
    for field, value in zip(df.schema.fields, row, strict=True):
        got = df.select(order_key(F.col(field.name), field.dataType)).first()[0]
        assert got == key_value(value, field.dataType), field
        assert str(got) != "-0.0"
    with pytest.raises(TypeError):
        key_type(T.BooleanType())
    with pytest.raises(ValueError):
        key_value(float("nan"), T.DoubleType())
    with pytest.raises(Exception, match="NaN"):
        spark.createDataFrame([(float("nan"),)], "x double").select(order_key(F.col("x"), T.DoubleType())).collect()


def test_footer_walk_tiles_the_file():
    assert walk_footers(324, [100, 60, 140], 8) == [(176, 140, 316), (108, 60, 168), (0, 100, 100)]
