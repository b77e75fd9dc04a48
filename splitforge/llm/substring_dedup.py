"""Substring dedup by known windows, given out as factors relative to the corpus.

The reference is the corpus itself: for each window of ``size`` words, its first place in
document order. A window is removed if it starts in a smaller document too, which a join of
windows with their first places tells. Known windows that follow each other here and at their
first places are one factor of the output; factors describe what is removed and don't decide it.
A greedy parse against reference blocks would have to look up the windows across each border of
its factors to remove as much, so the join stands in its place.

The reference is indexed in blocks of hash ranges. Only windows that may occur twice are
sent there: each window has an anchor (the least hash among its shorter shingles), equal
windows have equal anchors, and a bitmap of fixed size tells the anchors that two
different texts hold (false hits only add work). Texts equal as a whole are one text
there; its later copies are parsed against its first document. Windows and texts are told
apart by 128 bits.

Windows that occur very often, as a sample of all places shows, are not sent place by place:
a task sends the first place it saw of each, and the first of all goes to all tasks (a bounded
table). What the sample misses takes the usual way.

Null texts have no words; documents shorter than a window keep all; a null id is
kept whole and is no reference; an id stands for one text, and its repeated rows give equal
rows, none a duplicate of the other.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Bits, key_batches, materialise, mix64, shared_keys_bitmap, signed, steady, text_chunks, wide_word_hashes, window_hashes, window_owner, windows_at, word_spans

#: Words of an anchor shingle; bits of the anchor bitmap at least and at most.
ANCHOR_WORDS, BITMAP_LOG2, BITMAP_MOST_LOG2 = 5, 27, 30
#: One place in so many is sampled; a window sampled so often is frequent; frequent windows at most (they go to all tasks).
SAMPLE, FREQUENT, MOST_FREQUENT = 256, 8, 1 << 16


def _anchors(words: np.ndarray, size: int) -> np.ndarray:
    """The least shingle hash in each window, over one run of words."""
    grams = window_hashes(words, ANCHOR_WORDS)
    n = len(words) - size + 1
    out = grams[:n].copy()
    for k in range(1, size - ANCHOR_WORDS + 1):
        np.minimum(out, grams[k : k + n], out=out)
    return out


def _text_digest(words: np.ndarray, before: np.ndarray, place: np.ndarray) -> np.ndarray:
    """64-bit digest of each document's word sequence."""
    total = np.zeros(len(words) + 1, np.uint64)
    np.cumsum(mix64(words + mix64(place.astype(np.uint64))), out=total[1:])
    return mix64(total[before[1:]] - total[before[:-1]] + np.diff(before).astype(np.uint64))


@dataclass
class _Run:
    """A run of rows: bytes, word spans, two hashes of each word, two digests of each text, and its windows by document."""

    row: int
    end: int
    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    before: np.ndarray
    words: tuple[np.ndarray, np.ndarray]
    digest: tuple[np.ndarray, np.ndarray]
    inside: np.ndarray
    owner: np.ndarray
    anchors: np.ndarray

    def keys(self, at: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Both hashes of the windows that start at ``at``."""
        return windows_at(self.words[0], size, at, 0), windows_at(self.words[1], size, at, 1)


def _scan(batch: pa.RecordBatch, size: int, anchored: bool = True) -> Iterator[_Run]:
    for row, end, data, offsets in text_chunks(batch):
        starts, ends, before = word_spans(data, offsets)
        words = wide_word_hashes(data, starts, ends)
        owner = window_owner(before, size, len(starts))
        place = np.arange(len(starts)) - np.repeat(before[:-1], np.diff(before))
        digest = _text_digest(words[0], before, place), _text_digest(words[1], before, place)
        inside = np.flatnonzero(owner >= 0)
        anchors = _anchors(words[0], size)[inside] if anchored and len(inside) else np.zeros(0, np.uint64)
        yield _Run(row, end, data, starts, ends, before, words, digest, inside, owner[inside], anchors)


class _Frequent:
    """Frequent windows by both hashes, in order, and later their first places."""

    def __init__(self, rows: list[tuple[int, int]]):
        keys = np.array(rows, np.int64).reshape(-1, 2).view(np.uint64)
        order = np.lexsort((keys[:, 1], keys[:, 0]))
        _, one = np.unique(keys[order, 0], return_index=True)  # of equal first hashes one; the others go the usual way
        self.first, self.second = keys[order, 0][one], keys[order, 1][one]
        self.of, self.place = np.full(len(self.first), -1, np.int64), np.zeros(len(self.first), np.int32)

    def find(self, first: np.ndarray, second: np.ndarray) -> np.ndarray:
        """Number of each window, -1 for those that are not frequent."""
        if not len(self.first):
            return np.full(len(first), -1)
        at = np.minimum(np.searchsorted(self.first, first), len(self.first) - 1)
        return np.where((self.first[at] == first) & (self.second[at] == second), at, -1)


def parse(at: np.ndarray, of: np.ndarray, place: np.ndarray, size: int) -> list[tuple[int, int, int, int]]:
    """Factors (start, words, reference document, reference start) of known windows.

    ``at`` ascending window starts, each with its first reference (of, place).
    """
    if not len(at):
        return []
    cut = np.ones(len(at), bool)
    cut[1:] = (at[1:] != at[:-1] + 1) | (of[1:] != of[:-1]) | (place[1:] != place[:-1] + 1)
    first = np.flatnonzero(cut)
    last = np.r_[first[1:], len(at)] - 1
    return [(int(at[i]), int(at[j] - at[i]) + size, int(of[i]), int(place[i])) for i, j in zip(first, last, strict=True)]


def deduplicate(docs: DataFrame, size: int = 13, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, factors (and the kept text) per row of ``docs`` (doc_id, text)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")

    def outline(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["doc_id", "n_words", "d1", "d2", "k1", "k2"]
        for batch in steady(batches):
            for run in _scan(batch, size, anchored=False):
                n, (d1, d2) = run.end - run.row, run.digest
                nothing = pa.nulls(n, pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0)[run.row : run.end], pa.array(np.diff(run.before), pa.int64()), signed(d1), signed(d2), nothing, nothing], names=names)
                drawn = mix64(d2[run.owner] + run.inside.astype(np.uint64)) % np.uint64(SAMPLE) == 0
                k1, k2 = run.keys(run.inside[drawn], size)
                nothing = pa.nulls(len(k1), pa.int64())
                yield pa.RecordBatch.from_arrays([nothing, nothing, nothing, nothing, signed(k1), signed(k2)], names=names)

    found = materialise(docs.mapInArrow(outline, "doc_id long, n_words long, d1 long, d2 long, k1 long, k2 long"), "outline")
    often = found.where("k1 is not null").groupBy("k1", "k2").agg(F.count("*").alias("seen")).where(F.col("seen") >= FREQUENT)
    often = often.orderBy(F.desc("seen"), "k1", "k2").limit(MOST_FREQUENT).collect()  # MOST_FREQUENT rows at most
    frequent = _Frequent([(r.k1, r.k2) for r in often])
    known_often = spark.sparkContext.broadcast(frequent)
    found = found.where("n_words is not null").drop("k1", "k2")
    text = ["d1", "d2", "n_words"]
    whole = found.where("doc_id is not null").groupBy(*text).agg(F.min("doc_id").alias("least"))
    whole = materialise(whole, "texts")  # so that the join below may split a text with many copies
    # Later copies of a whole text, one row an id.
    copies = found.join(whole, text).where("doc_id > least")
    copies = materialise(copies.groupBy("doc_id").agg(F.min(F.struct("d1", "d2", "least")).alias("copy")), "copies")
    total, blocks = found.agg(F.sum("n_words")).first()[0] or 0, 64
    while blocks < total // (1 << 22):
        blocks *= 2
    bits_log2 = min(max(BITMAP_LOG2, int(total).bit_length() - 4), max(BITMAP_LOG2, BITMAP_MOST_LOG2))
    layout = Bits(blocks, bits_log2, np.zeros(0, np.uint8))

    def anchor_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for run in (run for batch in steady(batches) for run in _scan(batch, size)):
                new = np.ones(len(run.anchors), bool)
                new[1:] = (run.anchors[1:] != run.anchors[:-1]) | (run.owner[1:] != run.owner[:-1])
                yield run.anchors[new], run.digest[0][run.owner[new]]

        yield from key_batches(pairs(), layout)

    bitmap = shared_keys_bitmap(docs.mapInArrow(anchor_keys, "block int, keys binary, owners binary"), blocks, bits_log2)
    hits = spark.sparkContext.broadcast(bitmap)  # 2**BITMAP_MOST_LOG2 bits at most

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Places of windows that may be shared, by block; of frequent ones the first that the task saw."""
        table = known_often.value
        soonest, there = np.full(len(table.first), np.iinfo(np.int64).max), np.zeros(len(table.first), np.int32)
        names = ["block", "first", "second", "docs", "at"]
        for batch in steady(batches):
            valid, ids = np.asarray(batch.column(0).is_valid()), np.asarray(batch.column(0).fill_null(0))
            texts: list[tuple[int, int]] = []
            parts = []
            for run in _scan(batch, size):
                texts += zip(run.digest[0].tolist(), run.digest[1].tolist(), strict=True)
                pick = hits.value.has(run.anchors) & valid[run.row : run.end][run.owner]
                where, row = run.inside[pick], run.owner[pick]
                if not len(where):
                    continue
                keys, at, row = run.keys(where, size), (where - run.before[row]).astype(np.int32), run.row + row
                number = table.find(*keys)
                often = np.flatnonzero(number >= 0)
                if len(often):
                    order = often[np.lexsort((at[often], ids[row[often]], number[often]))]
                    order = order[np.r_[True, number[order][1:] != number[order][:-1]]]
                    order = order[ids[row[order]] < soonest[number[order]]]
                    soonest[number[order]], there[number[order]] = ids[row[order]], at[order]
                rare = number < 0
                parts.append((keys[0][rare], keys[1][rare], row[rare], at[rare]))
            if not parts:
                continue
            least: dict[tuple[int, int], int] = {}  # of equal texts in a batch only the least id is a reference
            for text, doc, sound in zip(texts, ids.tolist(), valid.tolist(), strict=True):
                if sound and least.get(text, doc) >= doc:
                    least[text] = doc
            own = np.fromiter((least.get(text) == doc for text, doc in zip(texts, ids.tolist(), strict=True)), bool, len(texts))
            first, second, row, at = (np.concatenate(x) for x in zip(*parts, strict=True))
            held = own[row]
            first, second, of, at = first[held], second[held], ids[row[held]], at[held]
            if not len(first):
                continue
            block = layout.block_of(first)
            order = np.argsort(block, kind="stable")
            for piece in np.split(order, np.flatnonzero(np.diff(block[order])) + 1):
                yield pa.RecordBatch.from_arrays([pa.array([block[piece[0]]], pa.int32()), *[pa.array([x[piece].tobytes()], pa.binary()) for x in (first, second, of, at)]], names=names)
        seen = np.flatnonzero(soonest < np.iinfo(np.int64).max)
        if len(seen):
            columns = (seen, seen, soonest[seen], there[seen])  # the window's number stands for its hashes
            yield pa.RecordBatch.from_arrays([pa.array([-1], pa.int32()), *[pa.array([x.tobytes()], pa.binary()) for x in columns]], names=names)

    def references(key: tuple, group: pa.Table) -> pa.Table:
        """Windows of one block that start in a smaller document, with their first place; of frequent ones the first place itself."""
        columns = (("first", np.uint64), ("second", np.uint64), ("docs", np.int64), ("at", np.int32))
        keys, more, of, at = (np.frombuffer(b"".join(group.column(c).to_pylist()), t) for c, t in columns)
        order = np.lexsort((at, of, more, keys))
        keys, more, of, at = keys[order], more[order], of[order], at[order]
        new = np.ones(len(keys), bool)
        new[1:] = (keys[1:] != keys[:-1]) | (more[1:] != more[:-1])
        first = np.flatnonzero(new)[np.cumsum(new) - 1]
        if key[0].as_py() < 0:
            number = pa.array(keys[new].astype(np.int64), pa.int64())
            return pa.table([pa.nulls(len(number), pa.int64()), pa.array(at[new], pa.int32()), pa.array(of[new], pa.int64()), pa.nulls(len(number), pa.int32()), number], names=names)
        later = of > of[first]
        first = first[later]
        return pa.table(
            [pa.array(of[later], pa.int64()), pa.array(at[later], pa.int32()), pa.array(of[first], pa.int64()), pa.array(at[first], pa.int32()), pa.nulls(len(first), pa.int64())], names=names
        )

    names = ["doc_id", "at", "of", "place", "frequent"]
    met = docs.mapInArrow(windows, "block int, first binary, second binary, docs binary, at binary").groupBy("block")
    known = met.applyInArrow(references, "doc_id long, at int, of long, place int, frequent long")
    if len(frequent.first):
        known = materialise(known, "known")
        for r in known.where("frequent is not null").collect():  # MOST_FREQUENT rows at most
            frequent.of[r.frequent], frequent.place[r.frequent] = r.of, r.at
        known = known.where("frequent is null").drop("frequent")
    known_often = spark.sparkContext.broadcast(frequent)
    known = known.join(copies.select("doc_id"), "doc_id", "left_anti")
    known = known.groupBy("doc_id").agg(F.collect_list(F.struct("at", "of", "place")).alias("known"))

    # What is known of an id meets there first; its text comes compressed, and only if a window of it may be known.
    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze, table = zstandard.ZstdCompressor(level=3), known_often.value
        for batch in steady(batches):
            column, ids = batch.column(1), np.asarray(batch.column(0).fill_null(0))
            valid = np.asarray(batch.column(0).is_valid())
            for run in _scan(batch, size):
                n = run.end - run.row
                maybe = hits.value.has(run.anchors)
                use = np.bincount(run.owner[maybe], minlength=n) > 0
                often: list[bytes | None] = [None] * n
                if len(table.first) and maybe.any():
                    where, row = run.inside[maybe], run.owner[maybe]
                    number = table.find(*run.keys(where, size))
                    later = (number >= 0) & valid[run.row + row] & (table.of[number] >= 0) & (table.of[number] < ids[run.row + row])
                    where, row, number = where[later], row[later], number[later]
                    cut = np.searchsorted(row, np.arange(n + 1))
                    places = [(where - run.before[row]).astype(np.int32), table.of[number], table.place[number]]
                    for d in np.unique(row).tolist():
                        often[d] = b"".join(x[cut[d] : cut[d + 1]].tobytes() for x in places)
                raw = run.data.tobytes()
                kept, shas = [], []
                for d in range(n):
                    s, e = run.before[d], run.before[d + 1]
                    joined = b" ".join([raw[a:b] for a, b in zip(run.starts[s:e].tolist(), run.ends[s:e].tolist(), strict=True)])
                    shas.append(hashlib.sha256(joined).hexdigest())
                    value = column[run.row + d]
                    kept.append(squeeze.compress(value.as_py().encode()) if (use[d] or with_text) and value.is_valid else None)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0)[run.row : run.end], pa.array(np.diff(run.before), pa.int64()), pa.array(shas, pa.string()), *map(signed, run.digest),
                        pa.array(kept, pa.binary()), pa.array(often, pa.binary()),
                    ],
                    names=["doc_id", "n_words", "sha", "d1", "d2", "text", "often"],
                )

    extra = copies.join(known, "doc_id", "full")
    rows = docs.mapInArrow(texts, "doc_id long, n_words long, sha string, d1 long, d2 long, text binary, often binary").join(extra, "doc_id", "left")
    same = (F.col("d1") == F.col("copy.d1")) & (F.col("d2") == F.col("copy.d2"))
    rows = rows.select("doc_id", "n_words", "sha", F.when(same, F.col("copy.least")).alias("copy_of"), "text", "known", "often")
    out_names = ["doc_id", "n_words", "n_removed", "kept_sha256", "factors", *["kept"] * with_text]
    nothing = hashlib.sha256(b"").hexdigest()
    factor = pa.list_(pa.struct([("start", pa.int32()), ("words", pa.int32()), ("of", pa.int64()), ("place", pa.int32())]))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            out: list[list] = [[] for _ in out_names]
            for doc, n, sha, copy_of, text, seen, often in zip(*(batch.column(c) for c in range(7)), strict=True):
                doc, n, sha, copy_of = doc.as_py(), n.as_py(), sha.as_py(), copy_of.as_py()
                removed, factors, kept = 0, [], None
                if copy_of is not None and n >= size:
                    removed, sha, kept = n, nothing, ""
                    factors = [(0, n, copy_of, 0)]
                elif seen.is_valid or often.is_valid:
                    at, of, place = _known_places(seen, often.as_py())
                    order = np.argsort(at, kind="stable")
                    order = order[np.r_[True, at[order][1:] != at[order][:-1]]]  # equal rows of an id
                    factors = parse(at[order], of[order], place[order], size)
                    gone = np.zeros(n, bool)
                    for start, words, _, _ in factors:
                        gone[start : start + words] = True
                    removed = int(gone.sum())
                    joined = _kept_words(text.as_py(), gone)
                    sha = hashlib.sha256(joined).hexdigest()
                    kept = joined.decode("utf-8", "replace")
                out[0].append(doc)
                out[1].append(n)
                out[2].append(removed)
                out[3].append(sha)
                out[4].append([dict(zip(("start", "words", "of", "place"), f, strict=True)) for f in factors])
                if with_text:
                    out[5].append(_kept_words(text.as_py(), np.zeros(n, bool)).decode("utf-8", "replace") if kept is None else kept)
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), factor, pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds, strict=False)], names=out_names)

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string, factors array<struct<start int, words int, of long, place int>>"
    return rows.mapInArrow(cut, schema + ", kept string" * with_text)


def _known_places(seen: pa.ListScalar, often: bytes | None) -> tuple[np.ndarray, ...]:
    """Starts of a document's known windows with their first places: those that met in blocks, and frequent ones."""
    out = [np.zeros(0, t) for t in (np.int32, np.int64, np.int32)]
    if seen.is_valid:
        out = [np.asarray(seen.values.field(f)) for f in ("at", "of", "place")]
    if often:
        n = len(often) // 16  # 4 + 8 + 4 bytes a window
        more = (np.frombuffer(often, t, n, o) for t, o in ((np.int32, 0), (np.int64, 4 * n), (np.int32, 12 * n)))
        out = [np.concatenate(x) for x in zip(out, more, strict=True)]
    return tuple(out)


def _kept_words(text: bytes | None, gone: np.ndarray) -> bytes:
    raw = zstandard.ZstdDecompressor().decompress(text) if text else b""
    data = np.frombuffer(raw, np.uint8)
    starts, ends, _ = word_spans(data, np.array([0, len(data)]))
    return b" ".join([raw[s:e] for s, e, g in zip(starts.tolist(), ends.tolist(), gone.tolist(), strict=True) if not g])


#: The same result over the table ``documents`` in SQL.
ORACLE = r"""
WITH words AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
windows AS (
  SELECT doc_id, i, array_to_string(w[i:i + 12], ' ') AS key FROM (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM words WHERE len(w) >= 13)),
firsts AS (SELECT key, min(doc_id) AS least FROM windows GROUP BY 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i + 13)) AS p FROM windows JOIN firsts USING (key) WHERE least < doc_id),
places AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM words),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY p) AS text, count(*) AS n FROM places ANTI JOIN gone USING (doc_id, p) GROUP BY 1)
SELECT w.doc_id, len(w.w)::BIGINT AS n_words, (len(w.w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(k.text, '')) AS kept_sha256
FROM words w LEFT JOIN kept k ON k.doc_id = w.doc_id
"""
