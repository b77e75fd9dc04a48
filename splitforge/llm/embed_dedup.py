"""Embedding near-duplicates by randomised-rotation binary codes.

A unit vector o is rotated at random and kept as signs c, with two correction numbers:
the inverse of <c, o>, which makes <c, q> / <c, o> an unbiased estimate of <o, q>,
and the width of its confidence bound. For a pair of cosine t at least, the error is
at most ``CONFIDENCE`` * sqrt((1 - t^2) (1 / <c, o>^2 - 1) / (d - 1)) but for a chance below 1e-10
at 64 dimensions; only pairs whose estimate plus this width reaches t are computed
exactly, in double precision.

Equal vectors are one, with their number; the others are compared block by block with those of
their length, all blocks with all (near-uniform vectors allow no exact pruning of blocks), so each
task holds two blocks of fixed size. Estimates are products with the codes' signs: at the lengths that embeddings have
a product of a whole tile costs less in numpy than counting the bits of its codes. A task returns link counts and a spanning forest of
each tile, never pairs. Vectors that take no part (see ``vectors``) link with nothing;
repeated rows of an id and vector are one vector; a null id has a null component.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise
from .components import connected_components
from .vectors import matrix, usable_vectors

CONFIDENCE = 6.0
#: Vectors of a block at most, blocks of a length at least (for as many vectors as that), and rows of a tile.
BLOCK_ROWS, LEAST_BLOCKS, LEAST_ROWS, TILE_ROWS = 16_384, 8, 1024, 512
#: Partitions of cells at most; further cells come one after another.
MOST_PARTS = 20_000
_SEED = 53


@functools.lru_cache(4)
def rotation(dims: int) -> np.ndarray:
    """A random orthogonal matrix, the same in every task."""
    q, r = np.linalg.qr(np.random.default_rng(_SEED).normal(size=(dims, dims)))
    return q * np.sign(np.diag(r))


def encode(unit: np.ndarray, turn: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(rotated vectors, packed sign codes, estimate factors, bound widths) of unit vectors."""
    rotated = unit @ turn.T
    signs = rotated >= 0
    dims = unit.shape[1]
    agree = np.abs(rotated).sum(1) / math.sqrt(dims)  # <c, o>
    factor = 1.0 / (agree * math.sqrt(dims))
    width = CONFIDENCE * np.sqrt((1 - threshold**2) * np.maximum(1 / agree**2 - 1, 0) / max(dims - 1, 1)) + 1e-6
    return rotated, np.packbits(signs, axis=1), factor, width


def estimates(codes: np.ndarray, factor: np.ndarray, rotated: np.ndarray) -> np.ndarray:
    """Estimated inner product of every coded vector with every rotated one."""
    signs = np.unpackbits(codes, axis=1, count=rotated.shape[1]).astype(np.float32) * np.float32(2) - np.float32(1)
    return (signs @ rotated.astype(np.float32).T) * factor.astype(np.float32)[:, None]


def _forest(rows: np.ndarray, cols: np.ndarray, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges from each id to the least id it is connected to within the pairs."""
    nodes, at = np.unique(np.concatenate([left[rows], right[cols]]), return_inverse=True)
    a, b = at[: len(rows)], at[len(rows) :]
    label = np.arange(len(nodes))
    while True:
        low = label.copy()
        np.minimum.at(low, a, label[b])
        np.minimum.at(low, b, low[a])
        low = low[low]
        if (low == label).all():
            break
        label = low
    other = label != np.arange(len(nodes))
    return nodes[other], nodes[label[other]]


def tile_links(left: np.ndarray, right: np.ndarray, turn: np.ndarray, threshold: float):
    """Yield (rows, cols) of the pairs of cosine ``threshold`` at least, tile by tile."""
    dims = left.shape[1]
    _, codes, factor, width = encode(left, turn, threshold)
    rotated = right @ turn.T
    for s in range(0, len(left), TILE_ROWS):
        e = min(s + TILE_ROWS, len(left))
        maybe = estimates(codes[s:e], factor[s:e], rotated) >= (threshold - width[s:e]).astype(np.float32)[:, None]
        rows, cols = np.nonzero(maybe)
        if not len(rows):
            continue
        some_rows, some_cols = np.unique(rows), np.unique(cols)
        if len(rows) * 8 > len(some_rows) * len(some_cols):  # dense: one exact product of all that are involved
            exact = left[s + some_rows] @ right[some_cols].T
            value = exact[np.searchsorted(some_rows, rows), np.searchsorted(some_cols, cols)]
        else:
            value = np.concatenate([np.einsum("ij,ij->i", left[s + rows[k : k + 65536]], right[cols[k : k + 65536]]) for k in range(0, len(rows), 65536)])
        yes = value >= threshold
        yield s + rows[yes], cols[yes]


def link(table: DataFrame, threshold: float = 0.95, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """vec_id, n_links, component_id, kept for each row of ``table`` (vec_id, embedding)."""
    rows = usable_vectors(table)
    rows = rows.withColumn("digest", F.sha2("vec", 256)).dropDuplicates(["vec_id", "digest"])
    copies = rows.groupBy("digest").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"), F.first("dims").alias("dims"), F.first("vec").alias("vec"))
    reps = materialise(copies, "codes")
    some = F.least(F.lit(LEAST_BLOCKS), F.ceil(F.count("*") / F.lit(min(LEAST_ROWS, block_rows))))
    sizes = reps.groupBy("dims").agg(F.greatest(some, F.ceil(F.count("*") / F.lit(block_rows))).cast("long").alias("blocks"))  # a row for each length
    sizes = materialise(sizes, "sizes")
    # A cell is much work on few bytes: as many partitions as cells, which adaptive execution does not put together.
    parts = sizes.agg(F.sum(F.col("blocks") * (F.col("blocks") + 1) / 2)).first()[0] or 1
    block = F.pmod(F.xxhash64("rep"), F.col("blocks"))
    cells = reps.join(sizes, "dims").select("dims", "rep", "copies", "vec", block.alias("own"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1)).alias("other"))
    cells = cells.select("dims", "rep", "copies", "vec", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))

    def compare(key: tuple, group: pa.Table) -> pa.Table:
        length, i, j = (k.as_py() for k in key)
        own, ids, copies = (np.asarray(group.column(c)) for c in ("own", "rep", "copies"))
        unit = matrix(group.column("vec"), length)
        unit = unit / np.linalg.norm(unit, axis=1, keepdims=True)
        left, right = np.flatnonzero(own == i), np.flatnonzero(own == j)
        links = np.zeros(len(ids), np.int64)
        a: list[np.ndarray] = []
        b: list[np.ndarray] = []
        for r, c in tile_links(unit[left], unit[right], rotation(length), threshold):
            if i == j:
                r, c = r[r != c], c[r != c]
                np.add.at(links, left[r], copies[right[c]])
            else:
                np.add.at(links, left[r], copies[right[c]])
                np.add.at(links, right[c], copies[left[r]])
            if len(r):
                x, y = _forest(r, c, ids[left], ids[right])
                a.append(x)
                b.append(y)
        some = np.flatnonzero(links)
        ends = np.concatenate([ids[some], *a]), np.concatenate([np.zeros(len(some), np.int64), *b]), np.concatenate([links[some], *[np.zeros(len(x), np.int64) for x in a]])
        return pa.table([pa.array(x, pa.int64()) for x in ends], names=["a", "b", "n"])

    cells = cells.repartition(int(min(parts, MOST_PARTS)), "dims", "i", "j")
    found = materialise(cells.groupBy("dims", "i", "j").applyInArrow(compare, "a long, b long, n long"), "cells")
    counts = found.where("n > 0").groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("n"))
    labels = connected_components(found.where("n = 0").select("a", "b")).withColumnRenamed("node", "rep")
    known = reps.select("rep", "digest", "copies").join(counts, "rep", "left").join(labels, "rep", "left")
    known = known.select("digest", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    of_id = rows.select("vec_id", "digest").join(known, "digest").groupBy("vec_id").agg(F.max("n_links").alias("n_links"), F.min("component_id").alias("component_id"))
    ids = table.select(F.col("vec_id").cast("long").alias("vec_id"))
    out = ids.join(of_id, "vec_id", "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


#: The same result over the table ``embeddings`` in SQL.
ORACLE = """
WITH RECURSIVE v AS (
  SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.95),
counts AS (SELECT a, count(*) AS n FROM links GROUP BY 1),
reach AS (SELECT vec_id AS a, vec_id AS c FROM embeddings UNION SELECT l.a, r.c FROM reach r JOIN links l ON l.b = r.a)
SELECT vec_id, coalesce(any_value(n), 0)::BIGINT AS n_links, min(c) AS component_id, vec_id = min(c) AS kept
FROM embeddings JOIN reach r ON r.a = vec_id LEFT JOIN counts ON counts.a = vec_id GROUP BY vec_id
"""
