"""Ranges of index keys."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .keys import Key, key_cut


@dataclass(frozen=True)
class KeyRange:
    """Keys between ``lo`` and ``hi``; None is unbounded. By default the upper end is open."""

    lo: Key | None = None
    hi: Key | None = None
    lo_closed: bool = True
    hi_closed: bool = False

    @staticmethod
    def point(key: Key) -> KeyRange:
        return KeyRange(key, key, True, True)

    @staticmethod
    def between(lo: object, hi: object, lo_closed: bool, hi_closed: bool, kind: T.DataType) -> KeyRange | None:
        """Keys whose column values lie between two Python values (None: unbounded), rounded inwards
        to keys; None if a value bounds no range."""
        cuts = [None if x is None else key_cut(x, kind) for x in (lo, hi)]
        if any(c is None and x is not None for c, x in zip(cuts, (lo, hi), strict=True)):
            return None
        low, high = cuts
        if low is not None:
            lo, lo_closed = low[1], lo_closed or low[0] != low[1]
        if high is not None:
            hi, hi_closed = high[0], hi_closed or high[0] != high[1]
        return _within_longs(KeyRange(lo, hi, lo_closed, hi_closed))

    @staticmethod
    def prefix(text: str) -> KeyRange:
        """All strings that begin with ``text``."""
        for k in range(len(text) - 1, -1, -1):
            if (code := ord(text[k])) < 0x10FFFF:
                code = 0xE000 if code == 0xD7FF else code + 1
                return KeyRange(text, text[:k] + chr(code))
        return KeyRange(text, None)

    @property
    def empty(self) -> bool:
        if self.lo is None or self.hi is None:
            return False
        return self.lo > self.hi or (self.lo == self.hi and not (self.lo_closed and self.hi_closed))

    def holds(self, key: Key) -> bool:
        low = self.lo is None or (key >= self.lo if self.lo_closed else key > self.lo)
        return low and (self.hi is None or (key <= self.hi if self.hi_closed else key < self.hi))

    def on(self, column: Column) -> Column:
        """The condition on a key column; false for null keys."""
        out = column.isNotNull()
        if self.lo is not None:
            out &= column >= F.lit(self.lo) if self.lo_closed else column > F.lit(self.lo)
        if self.hi is not None:
            out &= column <= F.lit(self.hi) if self.hi_closed else column < F.lit(self.hi)
        return out


#: A range that holds nothing.
NOTHING = KeyRange(0, 0)


def _within_longs(r: KeyRange) -> KeyRange:
    """The same range without bounds that no long reaches."""
    lo, hi = r.lo, r.hi
    least, most = -(1 << 63), (1 << 63) - 1
    if isinstance(lo, int) and (lo > most or (lo == most and not r.lo_closed)):
        return NOTHING
    if isinstance(hi, int) and (hi < least or (hi == least and not r.hi_closed)):
        return NOTHING
    lo = None if isinstance(lo, int) and lo < least else lo
    hi = None if isinstance(hi, int) and hi > most else hi
    return KeyRange(lo, hi, r.lo_closed, r.hi_closed)


def union(ranges: Iterable[KeyRange]) -> list[KeyRange]:
    """Disjoint ranges in order that hold the same keys."""
    out: list[KeyRange] = []
    ranges = list(ranges)
    unbounded = [r for r in ranges if not r.empty and r.lo is None]
    bounded = sorted((r for r in ranges if not r.empty and r.lo is not None), key=lambda r: (r.lo, not r.lo_closed))
    for r in [*unbounded, *bounded]:
        if out and _meets(out[-1], r):
            last, (hi, closed) = out[-1], _later(out[-1], r)
            out[-1] = KeyRange(last.lo, hi, last.lo_closed, closed)
        else:
            out.append(r)
    return out


def _meets(a: KeyRange, b: KeyRange) -> bool:
    if a.hi is None or b.lo is None:
        return True
    return b.lo < a.hi or (b.lo == a.hi and (a.hi_closed or b.lo_closed))


def _later(a: KeyRange, b: KeyRange) -> tuple[Key | None, bool]:
    if a.hi is None or b.hi is None:
        return None, False
    if a.hi == b.hi:
        return a.hi, a.hi_closed or b.hi_closed
    return (a.hi, a.hi_closed) if a.hi > b.hi else (b.hi, b.hi_closed)
