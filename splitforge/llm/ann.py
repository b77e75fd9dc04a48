"""Nearest neighbours by shifted space-filling curves.

Several orderings each project the vectors at random, shift and quantise the projections and
number the cells along a Hilbert curve. The keys of an ordering are cut in ranges; a query looks
at the ranges within a window around its own in every ordering; distances are exact, in double
precision, and the orderings' results merge.

The window is a share of the ordering. Vectors without structure (near-uniform directions in 64
dimensions, as the given ones) need wide windows for a recall of 0.9: no curve keeps
neighbours at such distances close. For clustered vectors ``window`` may be far smaller.

Ranges are split into parts of bounded size, so a vector with many copies fills parts, not a
task, and the queries that look at a part come in pieces of bounded size too. Null, zero and
non-finite vectors and null ids take no part. A vector is compared with those of its own length: each of
the MOST_CURVES most frequent lengths has its own orderings, rarer ones are searched whole.
Rows of equal ids count as one candidate, the nearest of them, and are none of their own id's.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, steady
from .vectors import matrix, usable_vectors

ORDERINGS, PROJECTED, BITS = 6, 8, 6
#: Share of an ordering's ranges on either side of the query's.
WINDOW = 0.125
#: Vectors of a part; ranges of an ordering at most (so their borders stay small), and at least, if so many vectors fall in each.
PART_ROWS, MOST_RANGES = 4096, 16_384
LEAST_RANGES, RANGE_ROWS = 16, 64
#: Queries that look at a part in one piece; lengths of vectors that have orderings.
QUERY_ROWS, MOST_CURVES = 4096, 16
_SEED = 47


def hilbert_keys(cells: np.ndarray, bits: int) -> np.ndarray:
    """Place along the Hilbert curve of each row of cell coordinates below 2**bits.

    The coordinates' Gray-coded form is built from the top bit down: at each
    level the lower bits of an axis are reflected or swapped with the first axis.
    """
    x = cells.T.astype(np.int64).copy()
    dims = len(x)
    top = 1 << (bits - 1)
    level = top
    while level > 1:
        low = level - 1
        for k in range(dims):
            high = (x[k] & level) != 0
            swap = np.where(high, 0, (x[0] ^ x[k]) & low)
            x[0] ^= np.where(high, low, swap)
            x[k] ^= swap
        level >>= 1
    for k in range(1, dims):
        x[k] ^= x[k - 1]
    fix, level = np.zeros_like(x[0]), top
    while level > 1:
        fix ^= np.where(x[-1] & level, level - 1, 0)
        level >>= 1
    x ^= fix
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for k in range(dims):
            key = key << 1 | (x[k] >> b & 1)
    return key


def ordering_keys(vectors: np.ndarray, ordering: int, scale: float, projected: int = PROJECTED, bits: int = BITS) -> np.ndarray:
    """Curve keys of one ordering; ``scale`` is the typical size of a projection."""
    rng = np.random.default_rng([_SEED, ordering])
    basis, _ = np.linalg.qr(rng.normal(size=(vectors.shape[1], max(1, min(projected, vectors.shape[1])))))
    shift = rng.uniform(0, 1, basis.shape[1])
    width = 6.0 * scale / (1 << bits)
    cells = np.floor(vectors @ basis / width + shift).astype(np.int64) + (1 << (bits - 1))
    return hilbert_keys(np.clip(cells, 0, (1 << bits) - 1), bits)


def nearest_rows(own: np.ndarray, own_ids: np.ndarray, asked: np.ndarray, asked_ids: np.ndarray, k: int) -> tuple[list[int], list[int], list[float]]:
    """(query id, id, distance) of the ``k`` nearest rows of each query, ties to the smaller id.

    Products give squared distances up to rounding; rows within its bound of the k-th are then
    measured exactly.
    """
    out: tuple[list, list, list] = ([], [], [])
    if not len(own):
        return out
    own_square = np.einsum("ij,ij->i", own, own)
    for first in range(0, len(asked), 256):
        block, ids = asked[first : first + 256], asked_ids[first : first + 256]
        square = np.einsum("ij,ij->i", block, block)
        with np.errstate(over="ignore", invalid="ignore"):
            rough = square[:, None] + own_square[None, :] - 2.0 * (block @ own.T)
        slack = 1e-13 * own.shape[1] * (square + own_square.max())
        rough[ids[:, None] == own_ids[None, :]] = np.inf
        for q, v, near, more in zip(ids.tolist(), block, rough, slack.tolist(), strict=True):
            if not np.isfinite(more) or np.isnan(near).any():  # too large for products: all rows are measured
                pick = np.flatnonzero(own_ids != q)
            elif len(near) > k:
                pick = np.flatnonzero(near <= np.partition(near, k - 1)[k - 1] + more)
                pick = pick[own_ids[pick] != q]
            else:
                pick = np.flatnonzero(own_ids != q)
            with np.errstate(over="ignore"):
                d = np.sqrt(((own[pick] - v) ** 2).sum(1))
            best = np.lexsort((own_ids[pick], d))[:k]
            out[0].extend([q] * len(best))
            out[1].extend(own_ids[pick[best]].tolist())
            out[2].extend(d[best].tolist())
    return out


def search(
    table: DataFrame, query: str = "vec_id % 100 = 0", k: int = 10, orderings: int = ORDERINGS, window: float = WINDOW, part_rows: int = PART_ROWS
) -> DataFrame:
    """query_id, rank, vec_id, score (Euclidean distance) of the ``k`` nearest rows found for the rows where ``query`` holds."""
    spark = table.sparkSession
    rows = usable_vectors(table)
    lengths = rows.groupBy("dims").agg(F.count("*").alias("rows")).orderBy(F.desc("rows"), "dims").limit(MOST_CURVES).collect()  # MOST_CURVES rows at most
    schema = "query_id long, rank int, vec_id long, score double"
    if not lengths:
        return spark.createDataFrame([], schema)
    ranges = {r.dims: int(max(1, min(MOST_RANGES, r.rows // RANGE_ROWS, max(LEAST_RANGES, -(-r.rows // part_rows))))) for r in lengths}

    def squares(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sums = [float(np.mean(np.frombuffer(v, np.float64) ** 2)) for v in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sums, pa.float64())], names=["dims", "s"])

    curved = rows.where(F.col("dims").isin(list(ranges)))
    means = curved.select("dims", "vec").mapInArrow(squares, "dims int, s double").groupBy("dims").agg(F.avg("s").alias("s")).collect()  # a row for each such length
    scales = {r.dims: float(np.sqrt(r.s)) if 0 < r.s < np.inf else 1.0 for r in means}

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["dims", "ordering", "key", "vec_id", "vec"]
        for batch in batches:
            dims = np.asarray(batch.column(1))
            for n in np.unique(dims).tolist():
                some = batch.take(pa.array(np.flatnonzero(dims == n)))
                x = matrix(some.column(2), n) if n in scales else np.zeros((len(some), 0))
                for o in range(orderings if n in scales else 1):
                    key = ordering_keys(x, o, scales[n]) if n in scales else np.zeros(len(some), np.int64)
                    yield pa.RecordBatch.from_arrays([some.column(1), pa.array([o] * len(some), pa.int32()), pa.array(key, pa.int64()), some.column(0), some.column(2)], names=names)

    keys = materialise(rows.mapInArrow(keyed, "dims int, ordering int, key long, vec_id long, vec binary"), "curves")
    borders = {}
    for n, count in ranges.items():
        if count == 1:
            continue
        cuts = F.percentile_approx("key", F.array(*[F.lit(i / count) for i in range(1, count)]), F.lit(20 * count))
        for r in keys.where(F.col("dims") == n).groupBy("ordering").agg(cuts.alias("cuts")).collect():
            borders[n, r.ordering] = np.unique(r.cuts)  # a frequent key may fill several ranges: they are one
    sent = spark.sparkContext.broadcast(borders)  # MOST_RANGES numbers an ordering at most

    def ranged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["dims", "ordering", "range", "vec_id", "vec"]
        for batch in steady(batches):
            n, o, key = (np.asarray(batch.column(c)) for c in range(3))
            at = np.zeros(len(o), np.int32)
            for own, cuts in sent.value.items():
                mine = (n == own[0]) & (o == own[1])
                at[mine] = np.searchsorted(cuts, key[mine], "right")
            yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(at, pa.int32()), *batch.columns[3:]], names=names)

    place = ["dims", "ordering", "range"]
    placed = keys.mapInArrow(ranged, "dims int, ordering int, range int, vec_id long, vec binary")
    sizes = placed.groupBy(*place).agg(F.ceil(F.count("*") / part_rows).alias("parts"))
    reach = F.lit(1)
    for n, count in ranges.items():
        reach = F.when(F.col("dims") == n, max(1, round(window * count))).otherwise(reach)
    near = placed.where(query).withColumn("range", F.explode(F.sequence(F.col("range") - reach, F.col("range") + reach)))
    asked = near.groupBy(*place).agg(F.ceil(F.count("*") / QUERY_ROWS).alias("pieces"))
    sizes = materialise(sizes.join(asked, place), "ranges")
    piece = lambda of: F.pmod(F.xxhash64("vec_id"), F.col(of))
    all_of = lambda of: F.explode(F.sequence(F.lit(0).cast("long"), F.col(of) - 1))
    candidates = placed.join(sizes, place).withColumn("part", piece("parts")).withColumn("piece", all_of("pieces"))
    near = near.join(sizes, place).withColumn("part", all_of("parts")).withColumn("piece", piece("pieces"))
    columns = [*place, "part", "piece", "vec_id", "vec"]
    both = candidates.select(*columns, F.lit(False).alias("query")).union(near.select(*columns, F.lit(True).alias("query")))

    def nearest(key: tuple, group: pa.Table) -> pa.Table:
        ids, asks = np.asarray(group.column("vec_id")), np.asarray(group.column("query"))
        x = matrix(group.column("vec"), key[0].as_py())
        found = nearest_rows(x[~asks], ids[~asks], x[asks], ids[asks], k)
        return pa.table([pa.array(c, t) for c, t in zip(found, (pa.int64(), pa.int64(), pa.float64()), strict=True)], names=["query_id", "vec_id", "score"])

    pairs = both.groupBy(*place, "part", "piece").applyInArrow(nearest, "query_id long, vec_id long, score double")
    pairs = pairs.groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return pairs.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
