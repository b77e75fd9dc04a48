"""Language identification by hyperdimensional profiles.

Every letter has a random vector of signs (from its code point); a trigram's vector
binds the cyclically permuted vectors of its letters by product; a document bundles
(adds) its trigrams; a language's prototype adds the unit vectors of its documents. The
prediction is the prototype of the largest cosine; equal cosines go to the smaller name.

Letters count lower-cased, runs of other characters as one gap. Null texts and texts
without letters are ``und`` with score 0, as is everything when there is nothing to learn
from. Of very many values of ``lang`` the MOST_LANGUAGES most frequent are learned. Whole texts count, however long. Null and repeated ids are treated like others.

Whether a text is of its predicted language at all is judged by its cosine. How near a
clean text comes depends on how many trigrams speak for it, so each language has a bar for
each size class: a share of a low quantile of what its labelled documents of that class
score when they are left out of their own prototype. Prototypes and bars then come from every labelled document.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, steady

DIMENSIONS = 512
#: Documents learned from for each language where no bars are asked for: a bounded sample, drawn by a digest of the id.
LEARN_DOCS = 3000
#: Languages learned at most, the most frequent values of ``lang``: prototypes go to all tasks.
MOST_LANGUAGES = 10_000
UNKNOWN = "und"
#: Texts handled at once.
RUN_CHARS, RUN_TEXTS = 1 << 18, 96
#: A bar is this share of this quantile of a class of at least so many labelled documents.
BAR_SHARE, BAR_QUANTILE, BAR_DOCS = 1 / 3, 0.1, 8
#: Scores are whole steps of one of so many in the quantiles, so that a class has few different ones however many documents it has.
BAR_STEPS = 1 << 14
#: Groups in which the bundles of tasks are added first.
BUNDLE_PARTS = 256
#: Size classes: whole powers of two of the effective number of trigrams.
SIZES = 32
_SEED = 41
_DIRECT = 128
_SCALE = 1 << 20


class Profiles:
    """Document vectors, with a worker's tables of letters and trigrams."""

    def __init__(self, dimensions: int = DIMENSIONS):
        self.dimensions = dimensions
        self.symbol = np.full(0x110000, -1, np.int32)
        self.letters = [self._letter(0x20)]  # symbol 0: the gap
        self.row = np.full(_DIRECT**3, -1, np.int32)
        self.far: dict[int, int] = {}
        self.vectors = np.zeros((0, dimensions), np.int8)
        self.used = 0

    def _letter(self, code: int) -> np.ndarray:
        return np.random.default_rng([_SEED, code]).integers(0, 2, self.dimensions, dtype=np.int8) * np.int8(2) - np.int8(1)

    def _symbols(self, text: str) -> np.ndarray:
        codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
        out = self.symbol[codes]
        if len(out) and out.min() < 0:
            for code in np.unique(codes[out < 0]).tolist():
                if chr(code).isalpha():
                    self.symbol[code] = len(self.letters)
                    self.letters.append(self._letter(code))
                else:
                    self.symbol[code] = 0
            out = self.symbol[codes]
        return out

    def _rows(self, symbols: np.ndarray) -> np.ndarray:
        """Table row of each trigram."""
        a, b, c = symbols[:-2].astype(np.int64), symbols[1:-1].astype(np.int64), symbols[2:].astype(np.int64)
        if len(symbols) > 2 and symbols.max() < _DIRECT:
            code = (a * _DIRECT + b) * _DIRECT + c
            out = self.row[code]
            if out.min() < 0:
                new = np.unique(code[out < 0])
                self._grow(np.stack([new // _DIRECT**2, new // _DIRECT % _DIRECT, new % _DIRECT], 1))
                self.row[new] = np.arange(self.used - len(new), self.used)
                out = self.row[code]
            return out
        code, at = np.unique((a << 42) | (b << 21) | c, return_inverse=True)
        rows = np.zeros(len(code), np.int64)
        for k, x in enumerate(code.tolist()):
            if x not in self.far:
                self._grow(np.array([[x >> 42, x >> 21 & 0x1FFFFF, x & 0x1FFFFF]]))
                self.far[x] = self.used - 1
            rows[k] = self.far[x]
        return rows[at]

    def _grow(self, trigrams: np.ndarray) -> None:
        need = self.used + len(trigrams)
        if need > len(self.vectors):
            more = np.zeros((max(need, 2 * len(self.vectors), 4096), self.dimensions), np.int8)
            more[: self.used] = self.vectors[: self.used]
            self.vectors = more
        letters = np.stack([self.letters[k] for k in np.unique(trigrams)])
        place = np.searchsorted(np.unique(trigrams), trigrams)
        bound = np.roll(letters, 2, 1)[place[:, 0]] * np.roll(letters, 1, 1)[place[:, 1]] * letters[place[:, 2]]
        self.vectors[self.used : need] = bound
        self.used = need

    def unit_vectors(self, texts: list[str | None]) -> np.ndarray:
        """A row of unit length for each text, zeros without letters."""
        return self.measured(texts)[0]

    def measured(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(unit vectors, size classes): repeated trigrams count little towards the size."""
        owners, rows = [], []
        for k, text in enumerate(texts):
            symbols = self._symbols(text) if text else np.zeros(0, np.int32)
            if not symbols.any():
                continue
            keep = np.ones(len(symbols), bool)
            keep[1:] = (symbols[1:] > 0) | (symbols[:-1] > 0)
            symbols = np.concatenate([[0], symbols[keep], [0]]).astype(np.int32)
            found = self._rows(symbols)
            rows.append(found)
            owners.append(np.full(len(found), k))
        out, sizes = np.zeros((len(texts), self.dimensions), np.float64), np.zeros(len(texts), np.int64)
        if not rows:
            return out, sizes
        rows, owners = np.concatenate(rows), np.concatenate(owners)
        seen = np.flatnonzero(np.bincount(rows, minlength=self.used))
        place = np.zeros(self.used, np.int64)
        place[seen] = np.arange(len(seen))
        counts = np.bincount(owners * len(seen) + place[rows], minlength=len(texts) * len(seen))
        counts = counts.reshape(len(texts), -1).astype(np.float32)
        out += counts @ self.vectors[seen].astype(np.float32)
        norm = np.linalg.norm(out, axis=1, keepdims=True)
        total, squares = counts.sum(1, dtype=np.float64), np.einsum("ij,ij->i", counts, counts, dtype=np.float64)
        sizes = np.minimum(np.log2(np.maximum(total**2 / np.maximum(squares, 1), 1)).astype(np.int64), SIZES - 1)
        return np.divide(out, norm, out=out, where=norm > 0), sizes


_PROFILES: dict[int, Profiles] = {}


def _profiles(dimensions: int) -> Profiles:
    found = _PROFILES.setdefault(dimensions, Profiles(dimensions))
    if found.used > 60_000:  # a worker's table starts anew rather than grow on noise
        found = _PROFILES[dimensions] = Profiles(dimensions)
    return found


def _runs(texts: pa.Array) -> Iterator[tuple[int, list[str | None]]]:
    """Runs of texts of bounded size and number."""
    start, held, size = 0, [], 0
    for k, value in enumerate(texts):
        text = value.as_py()
        if held and (size + len(text or "") > RUN_CHARS or len(held) >= RUN_TEXTS):
            yield start, held
            start, held, size = k, [], 0
        held.append(text)
        size += len(text or "")
    if held:
        yield start, held


def _labelled(docs: DataFrame, per_language: int | None) -> DataFrame:
    """(lang, text) of the documents that are learned from: about so many a language, or all."""
    rows = docs.where("lang is not null and text is not null").select("doc_id", "text", "lang")
    count = rows.groupBy("lang").agg(F.count("*").alias("rows")).orderBy(F.desc("rows"), "lang").limit(MOST_LANGUAGES)
    rows = rows.join(F.broadcast(count), "lang")
    if per_language is not None:
        chance = F.pmod(F.xxhash64("doc_id", F.lit(_SEED)), F.lit(1 << 30)) / float(1 << 30)
        rows = rows.where(chance * F.col("rows") < per_language)
    return rows.select("lang", "text")


def learn(docs: DataFrame, per_language: int = LEARN_DOCS, dimensions: int = DIMENSIONS) -> tuple[list[str], np.ndarray]:
    """(languages in order, unit prototypes) from rows (doc_id, text, lang)."""
    return _learn(_labelled(docs, per_language), dimensions)[:2]


def _learn(labelled: DataFrame, dimensions: int) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(languages in order, unit prototypes, lengths of the prototypes before) from rows (lang, text)."""

    def bundle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, sums = _profiles(dimensions), {}
        for batch in steady(batches):
            langs = batch.column(0).to_pylist()
            for start, texts in _runs(batch.column(1)):
                units = np.rint(own.unit_vectors(texts) * _SCALE).astype(np.int64)  # whole numbers: any order adds alike
                for k, unit in enumerate(units):
                    sums[langs[start + k]] = sums.get(langs[start + k], 0) + unit
        _PROFILES.clear()  # the worker goes on to other work
        part = TaskContext.get().partitionId() % BUNDLE_PARTS
        columns = [pa.array(list(sums), pa.string()), pa.array([part] * len(sums), pa.int32()), pa.array([v.tobytes() for v in sums.values()], pa.binary())]
        yield pa.RecordBatch.from_arrays(columns, names=["lang", "part", "bundle"])

    def add(key: tuple, table: pa.Table) -> pa.Table:
        total = np.sum([np.frombuffer(x, np.int64) for x in table.column("bundle").to_pylist()], 0)
        return pa.table({"lang": pa.array([key[0].as_py()], pa.string()), "bundle": pa.array([total.tobytes()], pa.binary())})

    schema = "lang string, bundle binary"
    found = labelled.mapInArrow(bundle, "lang string, part int, bundle binary").groupBy("lang", "part").applyInArrow(add, schema)
    found = found.groupBy("lang").applyInArrow(add, schema).collect()  # MOST_LANGUAGES rows at most
    found = sorted((r.lang, np.frombuffer(r.bundle, np.int64).astype(np.float64)) for r in found) if found else []
    lengths = np.array([np.linalg.norm(v) for _, v in found])
    units = np.array([v / (n or 1.0) for (_, v), n in zip(found, lengths, strict=True)]).reshape(len(found), dimensions)
    return [name for name, _ in found], units, lengths / _SCALE


def learn_bars(docs: DataFrame, dimensions: int = DIMENSIONS) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(languages in order, unit prototypes, languages x size classes: the least cosine that is of the language).

    All labelled documents are learned from.
    """
    labelled = _labelled(docs, None)
    languages, units, lengths = _learn(labelled, dimensions)
    if not languages:
        return languages, units, np.zeros((0, SIZES))
    sent = docs.sparkSession.sparkContext.broadcast(({name: k for k, name in enumerate(languages)}, units, lengths))

    def left_out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, (places, protos, long) = _profiles(dimensions), sent.value
        for batch in steady(batches):
            at = np.array([places[x] for x in batch.column(0).to_pylist()], np.int64)
            for start, texts in _runs(batch.column(1)):
                vectors, sizes = own.measured(texts)
                lang = at[start : start + len(texts)]
                n = long[lang]
                along = (vectors * protos[lang]).sum(1) * n  # with the whole bundle, of which the text is a part
                rest = np.sqrt(np.maximum(n * n - 2 * along + 1, 0))
                some = vectors.any(1) & (rest > 1e-3)
                columns = [lang[some], sizes[some], np.rint((along[some] - 1) / rest[some] * BAR_STEPS).astype(np.int64)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["lang", "size", "score"])
        _PROFILES.clear()

    scores = labelled.mapInArrow(left_out, "lang long, size long, score long").groupBy("lang", "size", "score").agg(F.count("*").alias("docs"))
    low = F.percentile("score", F.lit(BAR_QUANTILE), F.col("docs")) / BAR_STEPS
    rows = scores.groupBy("lang", "size").agg(low.alias("low"), F.sum("docs").alias("docs"))
    bars = np.full((len(languages), SIZES), np.nan)
    for r in rows.where(F.col("docs") >= BAR_DOCS).collect():  # a row for each language and size class
        bars[r.lang, r.size] = BAR_SHARE * r.low
    return languages, units, _filled(bars, dimensions)


def _filled(bars: np.ndarray, dimensions: int) -> np.ndarray:
    """Bars of all classes; -1, which lets everything through, where clean texts score no higher than chance may.

    Classes without enough documents take the bar of the next smaller one, as longer texts score
    higher; no bar is far below that one. A language without any takes the least that is above
    chance where all others have bars.
    """
    bars, chance = bars.copy(), 4 / np.sqrt(dimensions)
    for c in range(SIZES):
        if c:
            before = bars[:, c - 1]
            bars[:, c] = np.where(np.isnan(bars[:, c]), before, np.where(before > 0, np.maximum(bars[:, c], 0.75 * before), bars[:, c]))
        bars[bars[:, c] < chance, c] = -1.0
    known = ~np.isnan(bars)
    others = np.where(known.any(0) & ((bars > 0) | ~known).all(0), chance, -1.0)
    return np.where(known, bars, others)


def predict(docs: DataFrame, languages: list[str], prototypes: np.ndarray, bars: np.ndarray | None = None) -> DataFrame:
    """``docs`` plus lang_pred and score (the cosine, 0 at least); with bars also of_language.

    A text is of_language if it has a letter and, where any language was learned, reaches its bar.
    """
    sent = docs.sparkSession.sparkContext.broadcast((languages, prototypes, bars))  # languages x dimensions
    names = [c for c in docs.columns if c not in ("lang_pred", "score") and (bars is None or c != "of_language")]
    docs = docs.select(*names)
    place, dimensions = names.index("text"), prototypes.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _profiles(dimensions)
        langs, units, least = sent.value
        for batch in steady(batches):
            best, score, reached = [], [], []
            for _, texts in _runs(batch.column(place)):
                vectors, sizes = own.measured(texts)
                cosines = vectors @ units.T if len(langs) else np.zeros((len(texts), 1))
                known = vectors.any(1) & bool(langs)
                top = cosines.argmax(1)
                best += [langs[k] if yes else UNKNOWN for k, yes in zip(top.tolist(), known.tolist(), strict=True)]
                score += np.where(known, np.clip(cosines.max(1), 0, 1), 0).tolist()
                if least is not None:
                    reached += (known & (cosines.max(1) >= least[top, sizes]) if len(langs) else vectors.any(1)).tolist()
            columns = [pa.array(best, pa.string()), pa.array(score, pa.float64()), pa.array(reached, pa.bool_())]
            added = ["lang_pred", "score", "of_language"][: 2 if least is None else 3]
            yield pa.RecordBatch.from_arrays([*batch.columns, *columns[: len(added)]], names=[*names, *added])
        _PROFILES.clear()

    from pyspark.sql import types as T

    judged = [] if bars is None else [T.StructField("of_language", T.BooleanType())]
    schema = T.StructType([*docs.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), *judged])
    return docs.mapInArrow(run, schema)


def identify(docs: DataFrame, folds: int = 3, held_out_fold: int = 1) -> DataFrame:
    """doc_id, held_out, lang_pred, score; learned outside the held-out fold."""
    fold = crc_mod("doc_id", folds)
    languages, prototypes = learn(docs.where(fold != held_out_fold))
    rows = docs.select("doc_id", "text", (fold == held_out_fold).alias("held_out"))
    return predict(rows, languages, prototypes).select("doc_id", "held_out", "lang_pred", "score")
