"""Quality scores: random Fourier features, ridge regression, isotonic calibration.

Statistics of a document (character classes, word repetition, line shape) are
standardised and mapped by random cosines, whose products approximate a Gaussian kernel.
Partitions add up the normal equations of a ridge fit; out-of-fold scores of the
sample calibrate it isotonically. Labels are learned from a bounded sample.

Null and empty texts have the statistics of the empty text. Without labels of both
kinds the score is the mean label (0.5 without any). Labels repeated for an id count
once, by their largest value; null ids have no label.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, lower_ascii, materialise, steady, text_chunks, window_hashes, window_owner, word_hashes, word_spans

FEATURES = 256
RIDGE = 1e-2
#: Labelled rows learned from: a bounded sample, drawn by a digest of the id.
LEARN_ROWS = 20_000
_SEED = 43
_PARTS = 8

# Byte classes: lower, upper, digit, space, line end, "!", "|", other marks, stops, rest of ASCII, beyond ASCII.
_CLASS = np.full(256, 10, np.int64)
_CLASS[:128] = 9
for _k, _chars in enumerate(("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", " \t", "\n\r", "!", "|", "#$%&*@^~<>{}[]\\/_=+", ".,;:?'\"()-")):
    _CLASS[list(_chars.encode())] = _k
_CLASSES = 11
STATISTICS = _CLASSES + 10


def _runs(owner: np.ndarray, keys: np.ndarray, docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys and the largest count of a key, per document."""
    distinct, most = np.zeros(docs), np.zeros(docs)
    if len(keys):
        packed = np.sort((owner.astype(np.uint64) << np.uint64(42)) | (keys >> np.uint64(22)))
        first = np.flatnonzero(np.r_[True, packed[1:] != packed[:-1]])
        size = np.diff(np.r_[first, len(packed)])
        of = (packed[first] >> np.uint64(42)).astype(np.int64)
        distinct = np.bincount(of, minlength=docs).astype(float)
        np.maximum.at(most, of, size)
    return distinct, most


def statistics(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """A row of STATISTICS numbers for each document."""
    docs, size = len(offsets) - 1, np.diff(offsets)
    owner = np.repeat(np.arange(docs), size)
    counts = np.bincount(owner * _CLASSES + _CLASS[data], minlength=docs * _CLASSES).reshape(docs, _CLASSES)
    out = np.zeros((docs, STATISTICS))
    out[:, :_CLASSES] = np.sqrt(counts / np.maximum(size, 1)[:, None])
    starts, ends, before = word_spans(data, offsets)
    words = np.diff(before)
    some = np.maximum(words, 1)
    hashes = word_hashes(lower_ascii(data), starts, ends)
    of = np.repeat(np.arange(docs), words)
    distinct, most = _runs(of, hashes, docs)
    same = np.zeros(docs)
    if len(hashes) > 1:
        again = (hashes[1:] == hashes[:-1]) & (of[1:] == of[:-1])
        same = np.bincount(of[1:][again], minlength=docs)
    grams, gram_of = window_hashes(hashes, 3), window_owner(before, 3, len(hashes))
    inside = gram_of >= 0
    gram_distinct, gram_most = _runs(gram_of[inside], grams[inside], docs)
    length = np.bincount(of, ends - starts, docs)
    square = np.bincount(of, (ends - starts).astype(float) ** 2, docs)
    out[:, _CLASSES:] = np.stack(
        [
            np.log1p(words), np.log1p(size), length / some, np.sqrt(np.maximum(square / some - (length / some) ** 2, 0)),
            distinct / some, np.sqrt(most / some), np.sqrt(same / some),
            gram_distinct / np.maximum(words - 2, 1), np.sqrt(gram_most / np.maximum(words - 2, 1)), np.log1p(counts[:, 4] / some * 100),
        ],
        1,
    )
    return out


def document_statistics(docs: DataFrame) -> DataFrame:
    """(doc_id, stats array<float>) of whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            parts = [statistics(data, offsets) for _, _, data, offsets in text_chunks(batch)]
            flat = np.concatenate(parts) if parts else np.zeros((0, STATISTICS))
            lists = pa.ListArray.from_arrays(np.arange(len(flat) + 1, dtype=np.int32) * STATISTICS, flat.astype(np.float32).ravel())
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], names=["doc_id", "stats"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, stats array<float>")


def _matrix(lists: pa.Array) -> np.ndarray:
    return np.asarray(lists.flatten(), np.float64).reshape(len(lists), STATISTICS)


class Model:
    """A fitted scorer."""

    def __init__(self, mean: np.ndarray, scale: np.ndarray, features: int = FEATURES):
        rng = np.random.default_rng(_SEED)
        width = np.sqrt(2.0 * STATISTICS)  # about the median distance of standardised rows
        self.mean, self.scale = mean, scale
        self.turn = rng.normal(size=(STATISTICS, features)) / (0.5 * width)
        self.shift = rng.uniform(0, 2 * np.pi, features)
        self.weights: np.ndarray | None = None
        self.knots = np.array([[0.0, 0.5], [1.0, 0.5]])

    def features(self, stats: np.ndarray) -> np.ndarray:
        z = np.clip((stats - self.mean) / self.scale, -6, 6) @ self.turn + self.shift
        return np.hstack([np.cos(z) * np.sqrt(2.0 / z.shape[1]), np.ones((len(stats), 1))])

    def score(self, stats: np.ndarray) -> np.ndarray:
        raw = np.full(len(stats), 0.5) if self.weights is None else self.features(stats) @ self.weights
        return np.clip(np.interp(raw, self.knots[:, 0], self.knots[:, 1]), 0, 1)


def isotonic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """(x, mean y) of the blocks of the non-decreasing least-squares fit."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []  # sum x, sum y, rows
    for a, b in zip(x[order].tolist(), y[order].tolist(), strict=True):
        blocks.append([a, b, 1.0])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][2] >= blocks[-1][1] * blocks[-2][2]:
            last = blocks.pop()
            blocks[-1] = [p + q for p, q in zip(blocks[-1], last, strict=True)]
    return np.array([[a / n, b / n] for a, b, n in blocks])


def fit(stats: DataFrame, labels: DataFrame, learn_rows: int = LEARN_ROWS, folds: int = 5) -> Model:
    """Fit on labelled rows outside the held-out fold; ``labels`` is (doc_id, quality)."""
    learned = labels.where((crc_mod("doc_id", folds) != 0) & F.col("doc_id").isNotNull() & F.col("quality").isNotNull())
    learned = learned.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("quality").cast("double").alias("y"))
    rows = learned.count()
    chance = F.pmod(F.xxhash64("doc_id", F.lit(_SEED)), F.lit(1 << 30)) / float(1 << 30)
    half = F.pmod(F.xxhash64("doc_id", F.lit(_SEED + 1)), F.lit(2)).cast("int")
    sample = learned.where(chance * max(rows, 1) < learn_rows).withColumn("half", half)
    sample = materialise(stats.join(sample, "doc_id").select("y", "half", "stats"), "labelled")
    value = F.posexplode("stats").alias("k", "v")
    moments = {
        r.k: (r.mean, r.scale) for r in sample.select(value).groupBy("k").agg(F.avg("v").alias("mean"), F.stddev_pop("v").alias("scale")).collect()
    }
    if not moments:
        return Model(np.zeros(STATISTICS), np.ones(STATISTICS))
    mean = np.array([moments[k][0] for k in range(STATISTICS)])
    scale = np.array([moments[k][1] or 1.0 for k in range(STATISTICS)])
    model = Model(mean, np.maximum(scale, 1e-6))
    n = FEATURES + 1

    def equations(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((2, n, n + 1))
        for batch in steady(batches):
            z, y, of = model.features(_matrix(batch.column(2))), np.asarray(batch.column(0)), np.asarray(batch.column(1))
            for h in (0, 1):
                sums[h] += z[of == h].T @ np.column_stack([z[of == h], y[of == h]])
        yield pa.RecordBatch.from_arrays([pa.array([sums.tobytes()], pa.binary())], names=["sums"])

    sums = np.zeros((2, n, n + 1))
    for row in sample.coalesce(_PARTS).mapInArrow(equations, "sums binary").toLocalIterator():  # a matrix for each of a few partitions
        sums += np.frombuffer(row.sums, np.float64).reshape(sums.shape)

    def solve(s: np.ndarray) -> np.ndarray:
        return np.linalg.solve(s[:, :n] + RIDGE * np.eye(n), s[:, n])

    halves = [solve(sums[1]), solve(sums[0])]  # a half is scored by the other's fit

    def scores(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            z, of = model.features(_matrix(batch.column(2))), np.asarray(batch.column(1))
            raw = np.where(of == 0, z @ halves[0], z @ halves[1])
            yield pa.RecordBatch.from_arrays([pa.array(raw), batch.column(0)], names=["x", "y"])

    found = sample.mapInArrow(scores, "x double, y double").toPandas()  # LEARN_ROWS rows or so
    found = found.sort_values(["x", "y"])
    model.weights = solve(sums.sum(0))
    model.knots = isotonic(found["x"].to_numpy(), found["y"].to_numpy())
    return model


def score(stats: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score) of the statistics of documents."""
    sent = stats.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            found = sent.value.score(_matrix(batch.column(1)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.float64())], names=["doc_id", "score"])

    return stats.select("doc_id", "stats").mapInArrow(run, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    stats = materialise(document_statistics(docs), "stats")
    scored = score(stats, fit(stats, labels))
    return scored.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
