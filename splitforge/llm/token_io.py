"""Token-id output: frequency-ranked ids in byte-aligned variable-length coding.

Files (Parquet, written by Spark's own committer, so a lost task leaves nothing):
``blocks`` hold whole documents in ascending id order: ids, lengths, control bytes
(two bits a value: its bytes less one) apart from data bytes; ``ranks`` maps
ranks to ids, the most frequent first. A reader expands the control bytes by
a 256-row table and gathers all values of a block at once.

Null or empty text has the end id only; null ids sort first; repeated rows stay.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import drop_path, eight_bytes, first_bytes, materialise, mix64, scratch_path, steady, text_chunks

#: Ids a block holds before the next document opens a new one.
BLOCK_IDS = 1 << 18
COUNT_BLOCK = 1024
#: Text chunks a worker keeps, their ids and the bytes of long ones; its hash slots.
CACHE_CHUNKS, CACHE_IDS, CACHE_BYTES, SLOTS_LOG2 = 1_500_000, 1 << 24, 1 << 24, 22
_LATIN = "A-Za-z\\xc0-\\xd6\\xd8-\\xf6\\xf8-\\xff"

_LENGTHS = ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1).astype(np.uint8)  # control byte -> four sizes


def byte_letters() -> dict[int, str]:
    """The visible letter that byte-level vocabularies write for each byte: itself where it is printable, else 256 and up."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) if b in shown else chr(256 + hidden.index(b)) for b in range(256)}


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123)]] = True
_MARK = np.zeros(256, bool)
_MARK[[c for c in range(33, 127) if not chr(c).isalnum()]] = True
#: UTF-8 beginnings of white space beyond ASCII; a text that holds one is encoded whole by the library.
_WIDE_SPACE = (b"\xc2\x85", b"\xc2\xa0", b"\xe1\x9a\x80", b"\xe2\x80", b"\xe2\x81\x9f", b"\xe3\x80\x80")


def safe_cuts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Starts of chunks, at places where the tokenizer's pattern cuts whatever stands around them.

    That is before a single space or around another single white-space byte (both neighbours
    solid), and between a Latin letter and a punctuation mark.
    """
    n = len(data)
    cut = np.zeros(n + 1, bool)
    space = _SPACE[data]
    single = space.copy()
    single[1:] &= ~space[:-1]
    single[:-1] &= ~space[1:]
    single[-1:] = False
    cut[:-1] |= single
    cut[1:] |= single & (data != 32)
    letter = _LETTER[data]
    letter[1:] |= (data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] != 0x97) & (data[1:] != 0xB7)
    cut[1:n] |= letter[:-1] & _MARK[data[1:]]
    cut[offsets[:-1]] = True
    return np.flatnonzero(cut[:n])


class ByteTokenizer:
    """A tokenizers file with a worker's table of chunks.

    Chunks end where the pattern always cuts, so each is encoded once by the library, whatever text it
    stands in. Chunks of up to 16 bytes are held as two numbers and a length, longer ones as bytes: a
    hash only says where to look, and what is found there is compared whole. The table starts
    anew when it is full.
    """

    def __init__(self, path: str):
        import os
        import re

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.library.get_added_tokens_decoder().values()]
        self.size = self.library.get_vocab_size(with_added_tokens=True)
        self.kind = np.uint16 if self.size <= 1 << 16 else np.uint32
        self.word, self.plain = re.compile(f" ?[{_LATIN}]+"), re.compile("^ ?[A-Za-z]+$", re.M)
        self.merger = Tokenizer(self.library.model)
        self.letters = byte_letters()
        self.line_end = self.library.encode("\n", add_special_tokens=False).ids[-1]
        self._forget()

    def _forget(self) -> None:
        self.slots = np.full(1 << SLOTS_LOG2, -1, np.int32)
        self.keys = np.zeros((3, 1 << 16), np.uint64)  # first eight bytes, next eight, length
        self.starts, self.sizes = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64)
        self.pool, self.held, self.used = np.zeros(1 << 18, self.kind), 0, 0
        self.long: dict[bytes, int] = {}
        self.long_bytes = 0

    def _whole(self, text: str) -> np.ndarray:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, self.kind)

    def _encode_chunks(self, chunks: list[str]) -> list[bytes]:
        """Ids of different chunks. Plain words, which the pattern never cuts, go to the library's merge model
        in one call, with a line end as a token of its own between them."""
        plain = self.plain.findall("\n".join(chunks))
        other = [c for c in chunks if not c.isascii() and self.word.fullmatch(c)]
        words, found = plain + other, {}
        if words:
            parts = [self.letters[10]] * (2 * len(words))
            shown = "\n".join(plain).replace(" ", self.letters[32]).split("\n") if plain else []
            parts[::2] = shown + [c.encode().decode("latin-1").translate(self.letters) for c in other]
            ids = np.array(self.merger.encode_batch_fast([parts], is_pretokenized=True, add_special_tokens=False)[0].ids, self.kind)
            ends = np.flatnonzero(ids == self.line_end)
            if len(ends) == len(words):
                raw, width = ids.tobytes(), ids.itemsize
                ends *= width
                begins = np.concatenate([[0], ends[:-1] + width])
                found = {c: raw[i:j] for c, i, j in zip(words, begins.tolist(), ends.tolist(), strict=True)}
        return [found[c] if c in found else self._whole(c).tobytes() for c in chunks]

    @staticmethod
    def _slots_of(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The two slots where a chunk may stand."""
        h, mask = mix64(keys[0] ^ mix64(keys[1] + keys[2])), np.uint64((1 << SLOTS_LOG2) - 1)
        return (h & mask).astype(np.int64), (h >> np.uint64(SLOTS_LOG2) & mask).astype(np.int64)

    def _same(self, rows: np.ndarray, keys: np.ndarray) -> np.ndarray:
        """``rows`` where they hold the very chunks, else -1."""
        held = self.keys
        same = (held[0][rows] == keys[0]) & (held[1][rows] == keys[1]) & (held[2][rows] == keys[2])
        return np.where(same, rows, -1)

    def _rows(self, keys: np.ndarray) -> np.ndarray:
        """Table rows of short chunks, -1 where unknown."""
        one, two = self._slots_of(keys)
        out = self._same(self.slots[one], keys)
        lost = np.flatnonzero(out < 0)
        out[lost] = self._same(self.slots[two[lost]], keys[:, lost])
        return out

    def _add(self, keys: np.ndarray, blobs: list[bytes]) -> None:
        """New rows of chunks; those of length 0 are found by their bytes only."""
        ids = np.frombuffer(b"".join(blobs), self.kind)
        sizes = np.fromiter(map(len, blobs), np.int64, len(blobs)) // ids.itemsize
        first, last = self.held, self.held + len(blobs)
        while last > len(self.starts):
            self.starts, self.sizes = (np.concatenate([x, np.zeros_like(x)]) for x in (self.starts, self.sizes))
            self.keys = np.concatenate([self.keys, np.zeros_like(self.keys)], 1)
        while self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        self.keys[:, first:last], self.sizes[first:last] = keys, sizes
        self.starts[first:last] = self.used + np.cumsum(sizes) - sizes
        self.pool[self.used : self.used + len(ids)] = ids
        self.held, self.used = last, self.used + len(ids)
        short = np.flatnonzero(keys[2])
        one, two = (x[short] for x in self._slots_of(keys))
        self.slots[np.where(self.slots[one] < 0, one, two)] = first + short

    def encode_texts(self, data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
        """Ids of each text of a run of UTF-8 bytes."""
        if not len(data):
            return [np.zeros(0, self.kind)] * (len(offsets) - 1)
        if self.held > CACHE_CHUNKS or self.used > CACHE_IDS or self.long_bytes > CACHE_BYTES:
            self._forget()
        full = np.flatnonzero(np.diff(offsets))
        starts = safe_cuts(data, np.append(offsets[full], len(data)))
        ends = np.append(starts[1:], len(data))
        size, view, raw = ends - starts, eight_bytes(data), data.tobytes()
        keys = np.stack([first_bytes(view, starts, size), first_bytes(view, np.minimum(starts + 8, len(data)), np.maximum(size - 8, 0)), size.astype(np.uint64)])
        long = np.flatnonzero(size > 16)
        keys[:, long] = 0
        rows = self._rows(keys)
        words = [raw[s:e] for s, e in zip(starts[long].tolist(), ends[long].tolist(), strict=True)]
        rows[long] = [self.long.get(w, -1) for w in words]
        unknown = np.flatnonzero(rows < 0)
        if len(unknown):
            unknown = unknown[np.lexsort((keys[2, unknown], keys[1, unknown], keys[0, unknown]))]
            new = np.ones(len(unknown), bool)
            new[1:] = (keys[:, unknown[1:]] != keys[:, unknown[:-1]]).any(0)
            short = size[unknown] <= 16
            at = unknown[new & short]
            fresh = [w for w in dict.fromkeys(words) if w not in self.long]
            chunks = [raw[s:e].decode("utf-8", "replace") for s, e in zip(starts[at].tolist(), ends[at].tolist(), strict=True)]
            chunks += [w.decode("utf-8", "replace") for w in fresh]
            known = dict.fromkeys(chunks)
            for c, blob in zip(known, self._encode_chunks(list(known)), strict=True):
                known[c] = blob
            first = self.held
            self._add(np.concatenate([keys[:, at], np.zeros((3, len(fresh)), np.uint64)], 1), [known[c] for c in chunks])
            place = first + np.cumsum(new & short) - 1
            rows[unknown[short]] = place[short]
            self.long.update(zip(fresh, range(first + len(at), self.held), strict=True))
            self.long_bytes += sum(map(len, fresh))
            rows[long] = [self.long[w] for w in words]
        sizes = self.sizes[rows]
        upto = np.cumsum(sizes)
        ids = self.pool[np.arange(upto[-1]) + np.repeat(self.starts[rows] - upto + sizes, sizes)]
        border = np.concatenate([[0], upto])[np.searchsorted(starts, offsets)]
        out = [ids[s:e] for s, e in zip(border[:-1].tolist(), border[1:].tolist(), strict=True)]
        if any(x in raw for x in (*self.added, *_WIDE_SPACE)):
            for k, (s, e) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)):
                if any(x in raw[s:e] for x in (*self.added, *_WIDE_SPACE)):
                    out[k] = self._whole(raw[s:e].decode("utf-8", "replace"))
        return out

    def encode(self, text: str | None) -> np.ndarray:
        data = np.frombuffer((text or "").encode(), np.uint8)
        return self.encode_texts(data, np.array([0, len(data)]))[0]


_TOKENIZERS: dict[str, ByteTokenizer] = {}


def tokenizer(path: str) -> ByteTokenizer:
    if path not in _TOKENIZERS:
        _TOKENIZERS[path] = ByteTokenizer(path)
    return _TOKENIZERS[path]


def pack(values: np.ndarray) -> tuple[bytes, bytes]:
    """(control bytes, data bytes) of unsigned 32-bit values."""
    values = np.ascontiguousarray(values, np.uint32)
    extra = (values > 0xFF).view(np.uint8)
    width = 2
    if len(values) and values.max() > 0xFFFF:
        extra, width = extra + (values > 0xFFFF) + (values > 0xFFFFFF), 4
    raw = values.astype("<u2" if width == 2 else "<u4").view(np.uint8).reshape(-1, width)
    keep = np.empty(raw.shape, bool)
    for k in range(width):
        np.greater_equal(extra, k, out=keep[:, k])
    padded = np.zeros(-(-len(values) // 4) * 4, np.uint8)
    padded[: len(values)] = extra
    control = padded[::4] | padded[1::4] << 2 | padded[2::4] << 4 | padded[3::4] << 6
    return control.tobytes(), raw[keep].tobytes()


def unpack(control: bytes, data: bytes, n: int) -> np.ndarray:
    """The values that :func:`pack` was given."""
    size = _LENGTHS[np.frombuffer(control, np.uint8)].reshape(-1)[:n]
    start = np.cumsum(size, dtype=np.int64)
    start -= size
    raw = np.zeros(len(data) + 4, np.uint8)
    raw[: len(data)] = np.frombuffer(data, np.uint8)
    most = int(size.max(initial=1))
    if most <= 2:  # the usual case: bytes pair up
        pair = raw[:-1].astype(np.uint16) | raw[1:].astype(np.uint16) << 8
        return np.where(size > 1, pair[start], raw[start]).astype(np.uint32)
    out = raw[start].astype(np.uint32)
    for k in range(1, most):
        has = np.flatnonzero(size > k)
        out[has] |= raw[start[has] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


def _tokenize(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """(doc_id, n, ids compressed) rows, and rows (block, counts) of how often each id occurs."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, squeeze = tokenizer(path), zstandard.ZstdCompressor(level=1)
        total = np.zeros(-(-max(own.size, end_id + 1) // COUNT_BLOCK) * COUNT_BLOCK, np.int64)
        kind = np.uint16 if max(own.size, end_id + 1) <= 1 << 16 else np.uint32
        end = np.array([end_id], kind)
        names = ["doc_id", "n", "ids", "block", "counts"]
        for batch in steady(batches):
            sizes, blobs, held, waiting = [], [], [], 0
            for found in (ids for _, _, data, offsets in text_chunks(batch) for ids in own.encode_texts(data, offsets)):
                ids = np.concatenate([found.astype(kind, copy=False), end])
                sizes.append(len(ids))
                blobs.append(squeeze.compress(ids.tobytes()))
                held.append(ids)
                waiting += len(ids)
                if waiting > BLOCK_IDS:
                    total += np.bincount(np.concatenate(held), minlength=len(total))
                    held, waiting = [], 0
            if held:
                total += np.bincount(np.concatenate(held), minlength=len(total))
            rows = len(sizes)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(blobs, pa.binary()), pa.nulls(rows, pa.int32()), pa.nulls(rows, pa.binary())],
                names=names,
            )
        parts = total.reshape(-1, COUNT_BLOCK)
        used = np.flatnonzero(parts.any(1))
        yield pa.RecordBatch.from_arrays(
            [pa.nulls(len(used), pa.int64()), pa.nulls(len(used), pa.int64()), pa.nulls(len(used), pa.binary()), pa.array(used, pa.int32()), pa.array([parts[k].tobytes() for k in used], pa.binary())],
            names=names,
        )

    schema = "doc_id long, n long, ids binary, block int, counts binary"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def _id_counts(rows: DataFrame, size: int) -> np.ndarray:
    def add(key: tuple, table: pa.Table) -> pa.Table:
        parts = [np.frombuffer(x, np.int64) for x in table.column("counts").to_pylist()]
        return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), "counts": pa.array([np.sum(parts, 0).tobytes()], pa.binary())})

    out = np.zeros(-(-size // COUNT_BLOCK) * COUNT_BLOCK, np.int64)
    for row in rows.groupBy("block").applyInArrow(add, "block int, counts binary").toLocalIterator():
        out[row.block * COUNT_BLOCK : (row.block + 1) * COUNT_BLOCK] = np.frombuffer(row.counts, np.int64)
    return out[:size]


def write_tokens(docs: DataFrame, path: str, tokenizer_path: str, end_id: int = 0, partitions: int | None = None) -> None:
    """Tokenize ``docs`` (doc_id, text) and write the files under ``path``."""
    spark = docs.sparkSession
    done = materialise(_tokenize(docs, tokenizer_path, end_id), "ids")
    size = max(tokenizer(tokenizer_path).size, end_id + 1)
    counts = _id_counts(done.where("block is not null").select("block", "counts"), size)
    by_rank = np.lexsort((np.arange(size), -counts)).astype(np.uint32)
    rank_of = np.zeros(size, np.uint32)
    rank_of[by_rank] = np.arange(size, dtype=np.uint32)
    spark.createDataFrame([(by_rank.tobytes(),)], "by_rank binary").coalesce(1).write.parquet(f"{path}/ranks")
    sent = spark.sparkContext.broadcast(rank_of)  # one entry an id of the vocabulary
    kind = np.uint16 if size <= 1 << 16 else np.uint32

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks, loosen = sent.value, zstandard.ZstdDecompressor()
        shard, first, number = TaskContext.get().partitionId(), 0, 0
        held: list[tuple[int | None, np.ndarray]] = []

        def emit() -> pa.RecordBatch:
            values = np.concatenate([v for _, v in held])
            control, data = pack(ranks[values])
            return pa.RecordBatch.from_arrays(
                [
                    pa.array([shard], pa.int32()), pa.array([number], pa.int32()), pa.array([first], pa.int64()), pa.array([len(values)], pa.int64()),
                    pa.array([[d for d, _ in held]], pa.list_(pa.int64())), pa.array([[len(v) for _, v in held]], pa.list_(pa.int32())),
                    pa.array([control], pa.binary()), pa.array([data], pa.binary()),
                ],
                names=["shard", "block", "first", "n", "doc_ids", "lengths", "control", "data"],
            )

        count = 0
        for batch in steady(batches):
            for doc, blob in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                held.append((doc, np.frombuffer(loosen.decompress(blob.as_py()), kind)))
                count += len(held[-1][1])
                if count >= BLOCK_IDS:
                    yield emit()
                    first, number, count = first + count, number + 1, 0
                    held.clear()
        if held:
            yield emit()

    schema = "shard int, block int, first long, n long, doc_ids array<long>, lengths array<int>, control binary, data binary"
    rows = done.where("block is null").select("doc_id", "ids")
    ordered = rows.repartitionByRange(partitions, "doc_id") if partitions else rows.repartitionByRange("doc_id")
    ordered.sortWithinPartitions("doc_id").mapInArrow(blocks, schema).write.option("compression", "none").parquet(f"{path}/blocks")
    drop_path(spark, done.inputFiles()[0].rsplit("/", 1)[0]) if done.inputFiles() else None


def read_tokens(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """Per document of the files under ``path``: doc_id, start, n_tokens, ids_crc32 (and ids)."""
    by_rank = np.frombuffer(spark.read.parquet(f"{path}/ranks").first().by_rank, np.uint32)  # bounded by the vocabulary
    sent = spark.sparkContext.broadcast(by_rank)
    blocks = spark.read.parquet(f"{path}/blocks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steady(batches):
            for row in batch.to_pylist():
                ids = sent.value[unpack(row["control"], row["data"], row["n"])]
                sizes = np.array(row["lengths"], np.int64)
                starts = np.cumsum(sizes) - sizes
                raw = ids.astype("<u4").tobytes()
                out = [
                    pa.array([row["shard"]] * len(sizes), pa.int32()), pa.array(row["doc_ids"], pa.int64()), pa.array(row["first"] + starts, pa.int64()), pa.array(sizes, pa.int64()),
                    pa.array([zlib.crc32(raw[4 * s : 4 * (s + n)]) for s, n in zip(starts.tolist(), sizes.tolist(), strict=True)], pa.int64()),
                ]
                names = ["shard", "doc_id", "at", "n_tokens", "ids_crc32"]
                if with_ids:
                    out.append(pa.ListArray.from_arrays(np.append(starts, sizes.sum()).astype(np.int32), ids.astype(np.int32)))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(out, names=names)

    schema = "shard int, doc_id long, at long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids
    # One row a shard, whose count is the number of range partitions, not of documents.
    shards = blocks.groupBy("shard").agg(F.sum("n").alias("total"))
    shards = shards.select("shard", (F.sum("total").over(Window.orderBy("shard")) - F.col("total")).alias("base"))
    rows = blocks.mapInArrow(run, schema).join(F.broadcast(shards), "shard")
    return rows.select("doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens", "ids_crc32", *["ids"] * with_ids)


def token_table(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """Write ``docs`` to new files in the shared folder and read them back."""
    path = scratch_path(docs.sparkSession, "tokens")
    write_tokens(docs, path, tokenizer_path)
    return read_tokens(docs.sparkSession, path)
