"""Page directory: a search tree without pointers over the first keys of pages.

Levels are arrays; the entry above a group of ``fanout`` entries is the group's first key,
so a child's place follows from its parent's. Lookups find the lower bound.
"""

from __future__ import annotations

import bisect
import math
from collections.abc import Sequence
from dataclasses import dataclass

from .keys import Key
from .ranges import KeyRange


@dataclass(frozen=True)
class PageDirectory:
    levels: tuple[tuple[Key, ...], ...]  # the leaves first, the root last
    row_starts: tuple[int, ...]
    n_rows: int
    fanout: int

    @staticmethod
    def of_pages(first_keys: Sequence[Key], row_starts: Sequence[int], n_rows: int, fanout: int = 16) -> PageDirectory:
        if fanout < 2:
            raise ValueError("fanout must be 2 or more")
        levels = [tuple(first_keys)]
        while len(levels[-1]) > fanout:
            levels.append(levels[-1][::fanout])
        return PageDirectory(tuple(levels), tuple(row_starts), n_rows, fanout)

    @staticmethod
    def build(keys: Sequence[Key], page_rows: int, fanout: int = 16) -> PageDirectory:
        """Directory of sorted keys."""
        starts = range(0, len(keys), page_rows)
        return PageDirectory.of_pages([keys[s] for s in starts], list(starts), len(keys), fanout)

    @property
    def height(self) -> int:
        return len(self.levels)

    @property
    def nbytes(self) -> int:
        """Payload: eight bytes a number, the length of a string."""
        return sum(len(k.encode()) if isinstance(k, str) else 8 for level in self.levels for k in level) + 8 * len(self.row_starts)

    def page(self, key: Key) -> int | None:
        """The last page whose first key is below ``key``; None if there is none."""
        at = 0
        for level in reversed(self.levels):
            lo, hi = at, min(at + self.fanout, len(level))
            found = bisect.bisect_left(level, key, lo, hi) - 1
            if found < lo:
                return None
            at = found * self.fanout
        return at // self.fanout

    def rows(self, r: KeyRange) -> tuple[int, int]:
        """(first row, end row) of the pages that may hold keys of a range, by two walks down the tree."""
        first, end = 0, self.n_rows
        if self.row_starts:
            page = 0 if r.lo is None else self.page(r.lo) or 0
            first = self.row_starts[page]
            if r.hi is not None:
                past = self._upper(r.hi) if r.hi_closed else self.page(r.hi)
                end = first if past is None else self.row_starts[past + 1] if past + 1 < len(self.row_starts) else self.n_rows
        return first, max(first, end)

    def _upper(self, key: Key) -> int | None:
        """The last page whose first key is at or below ``key``; None if there is none."""
        at = 0
        for level in reversed(self.levels):
            lo, hi = at, min(at + self.fanout, len(level))
            found = bisect.bisect_right(level, key, lo, hi) - 1
            if found < lo:
                return None
            at = found * self.fanout
        return at // self.fanout

    def lookup(self, key: Key, keys: Sequence[Key]) -> int:
        """Row of the first key >= ``key`` (n_rows if none); ``keys`` is read in one page only."""
        page = self.page(key)
        if page is None:
            return 0
        start = self.row_starts[page]
        end = self.row_starts[page + 1] if page + 1 < len(self.row_starts) else self.n_rows
        return bisect.bisect_left(keys, key, start, end)


def expected_height(n_rows: int, page_rows: int, fanout: int) -> int:
    pages = max(1, math.ceil(n_rows / page_rows))
    height = 1
    while pages > fanout:
        pages = math.ceil(pages / fanout)
        height += 1
    return height
