"""Joining rows that come in order of (key, side): whole batches at a time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Joined rows of a piece.
PIECE_ROWS = 1 << 16


def run_starts(columns: list[pa.Array]) -> np.ndarray:
    """First rows of the runs of equal keys; nulls are equal to each other."""
    n = len(columns[0])
    new = np.zeros(n, bool)
    new[:1] = True
    for c in columns:
        a, b = c.slice(1), c.slice(0, max(n - 1, 0))
        differ = pc.fill_null(pc.not_equal(a, b), False)
        differ = pc.or_(differ, pc.xor(pc.is_null(a), pc.is_null(b)))
        new[1:] |= np.asarray(differ, bool)
    return np.flatnonzero(new)


def matches(starts: np.ndarray, right: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(left rows, right rows) of the products within runs, in pieces.

    ``right`` says which rows are of the right side; a run's left rows come first. A piece ends after a
    right row, so it may exceed PIECE_ROWS by a run's left rows.
    """
    group = np.searchsorted(starts, np.arange(len(right)), "right") - 1
    lefts = np.bincount(group[~right], minlength=len(starts))
    rows = np.flatnonzero(right)
    rows = rows[lefts[group[rows]] > 0]
    times = lefts[group[rows]]
    upto = np.cumsum(times)
    at = 0
    while at < len(rows):
        end = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + PIECE_ROWS, "right")))
        some, n = rows[at:end], times[at:end]
        ends = np.cumsum(n)
        within = np.arange(ends[-1]) - np.repeat(ends - n, n)
        yield np.repeat(starts[group[some]], n) + within, np.repeat(some, n)
        at = end


def fields(column: pa.StructArray) -> list[pa.Array]:
    """A struct's columns; those of a null struct are null."""
    return column.flatten()
