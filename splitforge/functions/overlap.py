"""How a key range and the keys of a split overlap.

Six classes, mutually exclusive and total: ``none`` (no row can match), ``point`` (one
key), ``full`` (both ends inside the split), ``left`` (it begins inside), ``right`` (it ends
inside), ``span`` (it covers the split). Classes that begin inside consult the directory.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .keys import Key
from .ranges import KeyRange

CLASSES = ("none", "point", "full", "left", "right", "span")
SEEKS = ("point", "full", "left")


def classify(r: KeyRange, first: Key | None, last: Key | None) -> str:
    if first is None or last is None or r.empty:
        return "none"
    if r.lo is not None and (r.lo > last or (r.lo == last and not r.lo_closed)):
        return "none"
    if r.hi is not None and (r.hi < first or (r.hi == first and not r.hi_closed)):
        return "none"
    if r.lo is not None and r.lo == r.hi:
        return "point"
    low = r.lo is not None and first <= r.lo
    high = r.hi is not None and r.hi <= last
    return {(True, True): "full", (True, False): "left", (False, True): "right", (False, False): "span"}[low, high]


def classify_columns(lo: Column, hi: Column, lo_closed: Column, hi_closed: Column, first: Column, last: Column) -> Column:
    """The same over columns; null bounds are unbounded, null keys mean no indexed rows."""
    no = F.lit(False)
    empty = F.coalesce((lo > hi) | ((lo == hi) & ~(lo_closed & hi_closed)), no)
    above = F.coalesce((lo > last) | ((lo == last) & ~lo_closed), no)
    below = F.coalesce((hi < first) | ((hi == first) & ~hi_closed), no)
    low, high = F.coalesce(first <= lo, no), F.coalesce(hi <= last, no)
    return (
        F.when(first.isNull() | last.isNull() | empty | above | below, "none")
        .when(F.coalesce(lo == hi, no), "point")
        .when(low & high, "full")
        .when(low, "left")
        .when(high, "right")
        .otherwise("span")
    )


def classify_range(r: KeyRange, first: Column, last: Column, key_type: str) -> Column:
    lo, hi = (F.lit(x).cast(key_type) for x in (r.lo, r.hi))
    return classify_columns(lo, hi, F.lit(r.lo_closed), F.lit(r.hi_closed), first, last)
