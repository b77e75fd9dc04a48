"""Order-preserving index keys.

A key is a long, a double or a string whose order is that of the column, and which
stock Parquet pages can prune by; time zone free for timestamps without zone.
"""

from __future__ import annotations

import calendar
import datetime
import decimal
import math
import operator
import time

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

Key = int | float | str
_EPOCH = datetime.datetime(1970, 1, 1)


def key_type(kind: T.DataType) -> str:
    """The Spark type of the index key of a column type."""
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DateType, T.TimestampType, T.TimestampNTZType)):
        return "long"
    if isinstance(kind, T.DecimalType) and kind.precision <= 18:
        return "long"
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return "double"
    if isinstance(kind, T.StringType):
        return "string"
    raise TypeError(f"{kind.simpleString()} cannot be an index key")


def order_key(column: Column, kind: T.DataType) -> Column:
    """Index key of a column; null stays null, NaN is an error, -0.0 is 0.0."""
    out = key_type(kind)
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("long")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(column)
    if isinstance(kind, T.TimestampNTZType):
        return F.timestamp_diff("MICROSECOND", F.lit(_EPOCH).cast("timestamp_ntz"), column)
    if isinstance(kind, T.DecimalType):
        return (column * F.lit(decimal.Decimal(10) ** kind.scale)).cast("decimal(38,0)").cast("long")
    if out == "double":
        value = column.cast("double")
        return F.when(F.isnan(value), F.raise_error(F.lit("NaN cannot be an index key"))).when(value == 0, F.lit(0.0)).otherwise(value)
    return column.cast(out)


_OPS = {"=": operator.eq, "<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}
_LONG = (-(1 << 63), (1 << 63) - 1)
#: Whole numbers that a double holds exactly, and digits of a decimal that a double tells apart.
_EXACT, _DOUBLE_DIGITS = 1 << 53, 15


def key_cut(value: object, kind: T.DataType) -> tuple[Key, Key] | None:
    """(greatest key at or below, least key at or above) a Python value; equal where the value is a key.

    A whole-number key may lie beyond its type by one, which no row reaches. None where the order of keys
    and that of the engine's own comparison might differ: such a value bounds no range.
    """
    if value is None:
        raise ValueError("null is no key")
    out = key_type(kind)
    if isinstance(value, bool):
        return None
    if isinstance(kind, (T.DateType, T.TimestampNTZType, T.TimestampType)):
        return _time_cut(value, kind)
    if out == "string":
        return (value, value) if isinstance(value, str) else None
    if not isinstance(value, (int, float, decimal.Decimal)):
        return None
    if isinstance(value, float) and not math.isfinite(value):
        if math.isnan(value):
            raise ValueError("NaN cannot be an index key")
        return (value, value) if out == "double" else None
    if out == "double":
        return (float(value) + 0.0,) * 2
    if isinstance(kind, T.DecimalType):
        if isinstance(value, float) and kind.precision > _DOUBLE_DIGITS:
            return None
        exact = decimal.Decimal(repr(value) if isinstance(value, float) else value)
        exact = exact.scaleb(kind.scale, decimal.Context(prec=200))
    else:
        if isinstance(value, float) and abs(value) >= _EXACT:
            return None
        exact = decimal.Decimal(value)
    low, high = (int(exact.to_integral_value(r)) for r in (decimal.ROUND_FLOOR, decimal.ROUND_CEILING))
    clamp = lambda k: min(max(k, _LONG[0] - 1), _LONG[1] + 1)
    return clamp(low), clamp(high)


def _time_cut(value: object, kind: T.DataType) -> tuple[int, int] | None:
    if not isinstance(value, datetime.date):
        return None
    timed = isinstance(value, datetime.datetime)
    if isinstance(kind, T.TimestampType):
        if not timed:
            return None  # its instant is a matter of the session's zone
        seconds = calendar.timegm(value.utctimetuple()) if value.tzinfo else int(time.mktime(value.timetuple()))  # as literals are made
        return (seconds * 1_000_000 + value.microsecond,) * 2
    if timed and value.tzinfo is not None:
        return None
    if isinstance(kind, T.TimestampNTZType):
        moment = value if timed else datetime.datetime(value.year, value.month, value.day)
        return ((moment - _EPOCH) // datetime.timedelta(microseconds=1),) * 2
    days = ((value.date() if timed else value) - _EPOCH.date()).days
    return days, days + (timed and value.time() != datetime.time())


def key_value(value: object, kind: T.DataType) -> Key:
    """The index key of a Python value, as :func:`order_key` makes it; an error if it is none."""
    cut = key_cut(value, kind)
    if cut is None or cut[0] != cut[1]:
        raise ValueError(f"{value!r} is no key of {kind.simpleString()}")
    return cut[0]


def literal(value: object, kind: T.DataType) -> Column:
    """A constant to compare a column with: dates and times without zone stay so, whatever the session's zone."""
    naive = isinstance(value, datetime.datetime) and value.tzinfo is None
    if naive and isinstance(kind, (T.DateType, T.TimestampNTZType)):
        return F.lit(value.isoformat(" ")).cast("timestamp_ntz")
    return F.lit(value)


def compare(column: Column, op: str, value: object, kind: T.DataType | None) -> Column:
    """``column op value``; whole numbers beyond all longs compare as they would if there were a type for them."""
    if isinstance(kind, T.IntegralType) and isinstance(value, int) and not _LONG[0] <= value <= _LONG[1]:
        return F.when(column.isNotNull(), F.lit((value > 0) == op.startswith("<") and op != "="))
    return _OPS[op](column, literal(value, kind))
