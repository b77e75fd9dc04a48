"""Shared tools: the shared scratch folder, Arrow text access, word hashing and
fixed-size membership bitmaps."""

from __future__ import annotations

import contextlib
import contextvars
import ctypes
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value of the contracts: words are maximal runs outside these bytes.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
SPACE_BYTES = (0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D)
#: Bytes of text handled by one numpy pass; a longer document is one pass alone.
CHUNK_BYTES = 1 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``; where it is unset in local mode (tests), a local one."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        jsc = spark.sparkContext._jsc.sc()
        if jsc.getCheckpointDir().isEmpty():
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="splitforge-ckpt-"))
        path = jsc.getCheckpointDir().get()
    return str(path).rstrip("/")


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, deleted when the driver ends."""
    path = f"{shared_dir(spark)}/splitforge-{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    made = _MADE.get()
    if made is not None:
        made.append(path)
    return path


#: Scratch paths made inside the open :func:`scratch_scope` of this thread.
_MADE: contextvars.ContextVar[list[str] | None] = contextvars.ContextVar("splitforge_scratch", default=None)


@contextlib.contextmanager
def scratch_scope(spark: SparkSession, *used: str) -> Iterator[list[str]]:
    """Drop ``used`` and the scratch paths made inside when it ends, but for the one made last, which stays in the list given.

    For a result that :func:`materialise` writes at the end: what it was made from is not read again.
    """
    made = list(used)
    token = _MADE.set(made)
    try:
        yield made
    finally:
        _MADE.reset(token)
        for path in made[:-1]:
            drop_path(spark, path)
        del made[:-1]


def drop_path(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and reread it: lineage ends
    there, so a lost executor costs a reread only."""
    path = scratch_path(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def crc_mod(column: Column | str, modulus: int) -> Column:
    """crc32 of the id as text, modulo ``modulus`` (null ids count as 0)."""
    column = F.col(column) if isinstance(column, str) else column
    return F.coalesce(F.crc32(column.cast("string").cast("binary")) % modulus, F.lit(0))


try:
    _TRIM = ctypes.CDLL("libc.so.6").malloc_trim
except (OSError, AttributeError):  # another C library keeps its own house
    _TRIM = None


def steady(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The batches; what one has used goes back to the system before the next, as workers live on."""
    for batch in batches:
        yield batch
        del batch
        pa.default_memory_pool().release_unused()
        if _TRIM is not None:
            _TRIM(0)


def utf8_view(array: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and int64 offsets of a string array without copying texts; null is empty."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    if array.null_count:
        array = array.fill_null("")
    if not len(array):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    wide = pa.types.is_large_string(array.type) or pa.types.is_large_binary(array.type)
    kind = np.int64 if wide else np.int32
    _, offsets, data = array.buffers()
    offsets = np.frombuffer(offsets, kind)[array.offset : array.offset + len(array) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def text_chunks(batch: pa.RecordBatch, column: str = "text") -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) over runs of rows of about CHUNK_BYTES."""
    data, offsets = utf8_view(batch.column(batch.schema.get_field_index(column)))
    row, rows = 0, len(offsets) - 1
    while row < rows:
        end = int(np.searchsorted(offsets, offsets[row] + CHUNK_BYTES, "right")) - 1
        end = min(max(end, row + 1), rows)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


_SPACE = np.zeros(256, bool)
_SPACE[list(SPACE_BYTES)] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser that spreads all 64 bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word, and the word count before each document."""
    if not len(data):
        empty = np.zeros(0, np.int64)
        return empty, empty, np.zeros(len(offsets), np.int64)
    solid = ~_SPACE[data]
    start, end = solid.copy(), solid.copy()
    start[1:] &= ~solid[:-1]
    end[:-1] &= ~solid[1:]
    full = offsets[:-1] < offsets[1:]
    first, last = offsets[:-1][full], offsets[1:][full] - 1
    start[first] = solid[first]
    end[last] = solid[last]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, offsets)


#: Bytes of a word that are hashed eight at a time; longer words are hashed one by one.
LONG_WORD = 64
_KEEP = np.array([(1 << 8 * k) - 1 for k in range(8)] + [(1 << 64) - 1], np.uint64)
_SEEDS = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F))


def eight_bytes(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place of ``data`` (and its end) as one number; zeros follow the data."""
    padded = np.zeros(len(data) + 8, np.uint8)
    padded[: len(data)] = data
    return np.ndarray(len(data) + 1, "<u8", padded, strides=(1,))


def first_bytes(view: np.ndarray, places: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Up to eight bytes from each place, as many as ``size`` says, of :func:`eight_bytes`."""
    return view[places] & _KEEP[np.minimum(size, 8)]


def _family_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, families: int) -> list[np.ndarray]:
    size, view = ends - starts, eight_bytes(data)
    out = [mix64(size.astype(np.uint64) * np.uint64(0xFF51AFD7ED558CCD) + seed) for seed in _SEEDS[:families]]
    part = first_bytes(view, starts, size)
    out = [mix64(x ^ part) for x in out]
    more, at = np.flatnonzero((size > 8) & (size <= LONG_WORD)), 8
    while len(more):
        part = first_bytes(view, starts[more] + at, size[more] - at)
        for x in out:
            x[more] = mix64(x[more] ^ part)
        at += 8
        more = more[size[more] > at]
    for k in np.flatnonzero(size > LONG_WORD).tolist():
        word = data[starts[k] : ends[k]].tobytes()
        for x, seed in zip(out, _SEEDS, strict=False):
            x[k] = xxhash.xxh3_64_intdigest(word, int(seed))
    return out


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each word: all its bytes, eight at a time, each step mixed before the next.

    Words of eight bytes or less differ in it for certain, as do other lengths of the same bytes but for chance.
    """
    return _family_hashes(data, starts, ends, 1)[0]


def wide_word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """:func:`word_hashes`, and a second hash of another family: 128 bits in all."""
    first, second = _family_hashes(data, starts, ends, 2)
    return first, second


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


_GRAMS = [mix64(np.arange(1, 65, dtype=np.uint64) * seed) | np.uint64(1) for seed in (np.uint64(0xD1342543DE82EF95), np.uint64(0xA24BAED4963EE407))]


def window_hashes(words: np.ndarray, size: int, family: int = 0) -> np.ndarray:
    """Hash of ``size`` consecutive words at every start where they fit in the array."""
    n, factors = len(words) - size + 1, _GRAMS[family]
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = words[:n] * factors[0]
    for k in range(1, size):
        out += words[k : k + n] * factors[k]
    return mix64(out + np.uint64(size))


def windows_at(words: np.ndarray, size: int, at: np.ndarray, family: int = 0) -> np.ndarray:
    """:func:`window_hashes` at some starts only."""
    factors = _GRAMS[family]
    out = words[at] * factors[0]
    for k in range(1, size):
        out += words[at + k] * factors[k]
    return mix64(out + np.uint64(size))


def signed(x: np.ndarray) -> pa.Array:
    """64-bit hashes as an Arrow column."""
    return pa.array(np.ascontiguousarray(x).view(np.int64), pa.int64())


def window_owner(counts_before: np.ndarray, size: int, total: int) -> np.ndarray:
    """Document of each window start, or -1 where the window leaves its document."""
    n = total - size + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    owner = np.repeat(np.arange(len(counts_before) - 1), np.diff(counts_before))
    return np.where(owner[:n] == owner[size - 1 :], owner[:n], -1)


class Bits:
    """A membership bitmap of fixed size, made of equal blocks.

    ``has`` may say yes wrongly, never no wrongly, so it can only add work.
    Its size is a parameter that doesn't grow with the data, so it may be broadcast.
    """

    def __init__(self, blocks: int, bits_log2: int, words: np.ndarray | None = None):
        self.blocks, self.block_bits = blocks, max(512, (1 << bits_log2) // blocks)
        self.bits = np.zeros(blocks * self.block_bits // 8, np.uint8) if words is None else words

    def block_of(self, keys: np.ndarray) -> np.ndarray:
        return (mix64(keys + np.uint64(77)) % np.uint64(self.blocks)).astype(np.int64)

    def _places(self, keys: np.ndarray) -> list[np.ndarray]:
        a = mix64(keys ^ np.uint64(0xA5A5A5A5DEADBEEF))
        b = mix64(a) | np.uint64(1)
        return [((a + b * np.uint64(k)) % np.uint64(self.block_bits)).astype(np.int64) for k in range(3)]

    def block_bitmap(self, keys: np.ndarray) -> np.ndarray:
        out = np.zeros(self.block_bits // 8, np.uint8)
        for p in self._places(keys):
            np.bitwise_or.at(out, p >> 3, (1 << (p & 7)).astype(np.uint8))
        return out

    def has(self, keys: np.ndarray) -> np.ndarray:
        base = self.block_of(keys) * self.block_bits
        yes = np.ones(len(keys), bool)
        for p in self._places(keys):
            at = base + p
            yes &= (self.bits[at >> 3] >> (at & 7).astype(np.uint8)) & 1 != 0
        return yes


def shared_keys_bitmap(rows: DataFrame, blocks: int, bits_log2: int) -> Bits:
    """Bitmap of the keys that at least two owners hold.

    ``rows`` (block int, keys binary of uint64, owners binary of uint64) holds
    key-owner pairs dealt to blocks by :meth:`Bits.block_of`. :func:`key_batches`
    sends a key that is shared within a task hardly more than once from there,
    whatever its frequency, so hot keys stay small.
    """

    def one(key: tuple, table: pa.Table) -> pa.Table:
        keys = np.frombuffer(b"".join(table.column("keys").to_pylist()), np.uint64)
        owners = np.frombuffer(b"".join(table.column("owners").to_pylist()), np.uint64)
        order = np.argsort(keys, kind="stable")
        keys, owners = keys[order], owners[order]
        again = np.zeros(len(keys), bool)
        again[1:] = keys[1:] == keys[:-1]
        starts = np.flatnonzero(~again)
        shared = np.minimum.reduceat(owners, starts) != np.maximum.reduceat(owners, starts)
        found = Bits(blocks, bits_log2, np.zeros(0, np.uint8)).block_bitmap(keys[starts][shared])
        return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), "bits": pa.array([found.tobytes()], pa.binary())})

    out = Bits(blocks, bits_log2)
    size = out.block_bits // 8
    for row in rows.groupBy("block").applyInArrow(one, "block int, bits binary").toLocalIterator():
        out.bits[row.block * size : (row.block + 1) * size] = np.frombuffer(row.bits, np.uint8)
    return out


#: Pairs that a mapper holds before it sends them, and its places for keys it need not send again.
KEY_PAIRS, PROVEN_LOG2 = 400_000, 16


def key_batches(pairs: Iterator[tuple[np.ndarray, np.ndarray]], bits: Bits) -> Iterator[pa.RecordBatch]:
    """:func:`key_rows` of (keys, owners) arrays, some KEY_PAIRS at a time.

    Keys once sent with two owners are known to be shared; those last sent so are remembered and
    left out from then on, so a frequent key is not sent with each batch of the task.
    """
    held: list[tuple[np.ndarray, np.ndarray]] = []
    waiting = 0
    proven = np.zeros(1 << PROVEN_LOG2, np.uint64)  # by its low bits; 0 stands for none, and that key is always sent

    def send() -> pa.RecordBatch:
        keys, owners = np.concatenate([k for k, _ in held]), np.concatenate([o for _, o in held])
        order = np.lexsort((owners, keys))
        keys, owners = keys[order], owners[order]
        shared = keys[1:][(keys[1:] == keys[:-1]) & (owners[1:] != owners[:-1])]
        proven[(shared & np.uint64(len(proven) - 1)).astype(np.int64)] = shared
        return key_rows(keys, owners, bits)

    for keys, owners in pairs:
        new = (proven[(keys & np.uint64(len(proven) - 1)).astype(np.int64)] != keys) | (keys == 0)
        held.append((keys[new], owners[new]))
        waiting += len(held[-1][0])
        if waiting >= KEY_PAIRS:
            yield send()
            held, waiting = [], 0
    if waiting:
        yield send()


def key_rows(keys: np.ndarray, owners: np.ndarray, bits: Bits) -> pa.RecordBatch:
    """Rows for :func:`shared_keys_bitmap` of pairs in order: per key its smallest and largest owner."""
    edge = np.ones(len(keys) + 1, bool)
    edge[1:-1] = keys[1:] != keys[:-1]
    first, last = edge[:-1], edge[1:]
    pick = first | (last & ~first)
    keys, owners = keys[pick], owners[pick]
    block = bits.block_of(keys)
    order = np.argsort(block, kind="stable")
    keys, owners, block = keys[order], owners[order], block[order]
    cut = np.flatnonzero(np.diff(block)) + 1
    starts, ends = np.r_[0, cut], np.r_[cut, len(block)]
    if not len(block):
        starts = ends = np.zeros(0, np.int64)
    return pa.RecordBatch.from_arrays(
        [
            pa.array(block[starts], pa.int32()),
            pa.array([keys[s:e].tobytes() for s, e in zip(starts, ends, strict=True)], pa.binary()),
            pa.array([owners[s:e].tobytes() for s, e in zip(starts, ends, strict=True)], pa.binary()),
        ],
        names=["block", "keys", "owners"],
    )
