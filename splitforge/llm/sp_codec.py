"""SentencePiece (merge type) encoding and decoding.

Encoding is exact: Aho-Corasick finds all vocabulary matches of a segment, the
longest at each place is tried first, a token stays only if re-merging it with its
left neighbour gives the same two tokens, and a bitfield remembers the
positions from which no valid rest exists. Segments are cut where no piece can
cross (before spaces, around line ends, between a letter and punctuation that
no piece joins; all derived from the vocabulary), so they are encoded once per
worker. Decoding gathers piece bytes by table.

Null text is the empty text; the empty text has the end id only. Very long texts
are whole. Other columns pass through :func:`encode_documents` untouched.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import groupby

import ahocorasick
import numpy as np
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import steady

SPACE_MARK = "▁"
_LATIN = "A-Za-zÀ-ÖØ-öø-ÿ"
_PUNCTUATION = ".,!?;:|$%&*#\"()="
#: Segments kept by a worker and their letters before its cache starts anew; longer segments are not kept.
CACHE_SEGMENTS, CACHE_LETTERS, LONG_SEGMENT = 600_000, 1 << 23, 256
#: Token pairs whose compatibility a worker remembers.
CACHE_PAIRS = 400_000
#: Documents whose ids are held at once.
ROWS = 256


class Table:
    """Byte strings by id, joined for many ids at once by numpy."""

    def __init__(self, items: list[bytes]):
        self.data = np.frombuffer(b"".join(items), np.uint8)
        self.size = np.fromiter(map(len, items), np.int64, len(items))
        self.start = np.cumsum(self.size) - self.size

    def join(self, ids: np.ndarray) -> bytes:
        size = self.size[ids]
        ends = np.cumsum(size)
        if not len(ids) or not ends[-1]:
            return b""
        at = np.arange(ends[-1]) + np.repeat(self.start[ids] - ends + size, size)
        return self.data[at].tobytes()


class Codec(dict):
    """Encoder and decoder of one model file; as a dict, the segments' ids as bytes."""

    def __init__(self, model_path: str):
        super().__init__()
        sp = sentencepiece.SentencePieceProcessor(model_file=model_path)
        pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size())]
        self.end_id = sp.eos_id()
        special = [sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) for i in range(len(pieces))]
        self.byte_ids = {int(p[1:-1], 16): i for i, p in enumerate(pieces) if sp.is_byte(i)}
        self.ids = {p: i for i, p in enumerate(pieces) if not special[i] and not sp.is_byte(i)}
        self.pieces = pieces
        self.score = {p: sp.get_score(i) for p, i in self.ids.items()}
        self.kind = np.uint16 if len(pieces) <= 1 << 16 else np.uint32
        self.automaton = ahocorasick.Automaton()
        for p in self.ids:
            self.automaton.add_word(p, len(p))
        self.automaton.make_automaton()
        byte_of = {i: bytes([b]) for b, i in self.byte_ids.items()}
        self.bytes_of = Table(
            [b"" if special[i] else byte_of.get(i) or p.replace(SPACE_MARK, " ").encode() for i, p in enumerate(pieces)]
        )
        self.decimals = Table([b"%d " % i for i in range(len(pieces))])
        self.pairs: dict[tuple[str, str], bool] = {}
        self.letters = 0
        self.known = frozenset(p for p in self.ids if len(p) == 1)
        self.pattern = self._segment_pattern()

    def _segment_pattern(self) -> re.Pattern | None:
        crossing = re.compile(f"[^{SPACE_MARK}]{SPACE_MARK}")
        if any(crossing.search(p) or ("\n" in p and len(p) > 1) for p in self.ids):
            return None  # pieces cross words: a text is one segment
        joined = {p[k] for p in self.ids for k in range(1, len(p)) if re.match(f"[{_LATIN}]", p[k - 1])}
        stops = re.escape("".join(c for c in _PUNCTUATION if c not in joined)) or "\n"
        m = SPACE_MARK
        return re.compile(f"{m}*[{_LATIN}]+(?=[{stops}\n])|{m}*[^{m}\n]+|{m}+|\n")

    def merge(self, text: str) -> list[str]:
        """Tokens of a short text by repeated best merge, leftmost among equals."""
        parts = list(text)
        while len(parts) > 1:
            best = max(
                ((self.score[c], -k) for k in range(len(parts) - 1) if (c := parts[k] + parts[k + 1]) in self.score),
                default=None,
            )
            if best is None:
                break
            k = -best[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return parts

    def _fits(self, left: str, right: str) -> bool:
        """Whether two tokens stay when their text is merged anew; nothing on the left asks for ``right`` alone."""
        if len(self.pairs) > CACHE_PAIRS:
            self.pairs.clear()
        known = self.pairs[left, right] = self.merge(left + right) == ([left, right] if left else [right])
        return known

    def tokens(self, text: str) -> list[str]:
        """Exact tokens of a text without unknown characters."""
        n, pairs = len(text), self.pairs
        at: list[list[int]] = [[] for _ in range(n)]
        for end, size in self.automaton.iter(text):
            at[end + 1 - size].append(size)
        failed = bytearray(n // 8 + 1)  # bit k: no valid rest from k after the tokens tried there
        out: list[str] = []
        tries: list[int] = []
        pos, left, k = 0, "", len(at[0]) - 1 if n else -1
        while pos < n:
            sizes = at[pos]
            while k >= 0:
                end = pos + sizes[k]
                if not failed[end >> 3] >> (end & 7) & 1:
                    piece = text[pos:end]
                    fits = pairs.get((left, piece))
                    if fits is None:
                        fits = self._fits(left, piece)
                    if fits:
                        break
                k -= 1
            if k >= 0:
                out.append(piece)
                tries.append(k - 1)
                pos, left = end, piece
                k = len(at[pos]) - 1 if pos < n else -1
            elif out:
                failed[pos >> 3] |= 1 << (pos & 7)
                pos -= len(out.pop())
                k = tries.pop()
                left = out[-1] if out else ""
            else:
                return self.merge(text)
        return out

    def __missing__(self, segment: str) -> bytes:
        ids: list[int] = []
        if self.known.issuperset(segment):
            ids = [self.ids[p] for p in self.tokens(segment)]
        else:
            for known, run in groupby(segment, self.known.__contains__):
                part = "".join(run)
                ids += [self.ids[p] for p in self.tokens(part)] if known else [self.byte_ids[b] for b in part.encode("utf-8", "replace")]
        out = np.array(ids, self.kind).tobytes()
        if len(segment) <= LONG_SEGMENT:
            self[segment] = out
            self.letters += len(segment)
        return out

    def encode(self, text: str | None) -> np.ndarray:
        """All ids of a text, the end id last."""
        end = np.array([self.end_id], self.kind).tobytes()
        if not text:
            return np.frombuffer(end, self.kind)
        if len(self) > CACHE_SEGMENTS or self.letters > CACHE_LETTERS:
            self.clear()
            self.letters = 0
        marked = SPACE_MARK + text.replace(" ", SPACE_MARK)
        segments = self.pattern.findall(marked) if self.pattern else [marked]
        return np.frombuffer(b"".join(map(self.__getitem__, segments)) + end, self.kind)

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        """UTF-8 of the decoded text: one leading space, put there by encoding, goes."""
        out = self.bytes_of.join(ids).removeprefix(b" ")
        return out.decode("utf-8", "replace").encode()


_CODECS: dict[str, Codec] = {}


def codec(model_path: str) -> Codec:
    """The codec of a model file, one for each worker."""
    if model_path not in _CODECS:
        _CODECS[model_path] = Codec(model_path)
    return _CODECS[model_path]


def encode_documents(docs: DataFrame, model_path: str, text: str = "text", ids: str = "ids") -> DataFrame:
    """``docs`` plus its ids (array<int>, replacing a column of that name)."""
    if ids in docs.columns:
        docs = docs.drop(ids)
    schema = T.StructType([*docs.schema.fields, T.StructField(ids, T.ArrayType(T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(model_path)
        for batch in steady(batches):
            found = [own.encode(t.as_py()).astype(np.int32) for t in batch.column(batch.schema.get_field_index(text))]
            offsets = np.cumsum([0, *map(len, found)]).astype(np.int32)
            lists = pa.ListArray.from_arrays(offsets, np.concatenate(found) if found else np.zeros(0, np.int32))
            yield pa.RecordBatch.from_arrays([*batch.columns, lists], names=[*batch.schema.names, ids])

    return docs.mapInArrow(run, schema)


def decode_documents(docs: DataFrame, model_path: str, ids: str = "ids", text: str = "decoded") -> DataFrame:
    """``docs`` plus the decoded text of its ids."""
    if text in docs.columns:
        docs = docs.drop(text)
    schema = T.StructType([*docs.schema.fields, T.StructField(text, T.StringType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(model_path)
        for batch in steady(batches):
            lists = batch.column(batch.schema.get_field_index(ids))
            found = [own.decode_bytes(np.array(x.as_py() or [], np.int64)).decode() for x in lists]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.string())], names=[*batch.schema.names, text])

    return docs.mapInArrow(run, schema)


def round_trip_digests(docs: DataFrame, model_path: str, keep: tuple[str, ...] = (), with_ids: bool = False) -> DataFrame:
    """Per document: doc_id, ``keep``, n_tokens, ids_sha256, decoded_sha256 of encoding and decoding it (and the ids)."""
    rows = docs.select(docs["doc_id"].cast("long").alias("doc_id"), *keep, docs["text"].alias("__text"))
    names = ["doc_id", *keep, "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(model_path)
        for batch in steady(batches):
            texts = batch.column(len(keep) + 1)
            for first in range(0, len(texts), ROWS):
                found = [own.encode(t.as_py()) for t in texts[first : first + ROWS]]
                out = [
                    *[c[first : first + ROWS] for c in batch.columns[:-1]],
                    pa.array(list(map(len, found)), pa.int64()),
                    pa.array([hashlib.sha256(own.decimals.join(ids)[:-1]).hexdigest() for ids in found], pa.string()),
                    pa.array([hashlib.sha256(own.decode_bytes(ids)).hexdigest() for ids in found], pa.string()),
                ]
                if with_ids:
                    offsets = np.cumsum([0, *map(len, found)]).astype(np.int32)
                    out.append(pa.ListArray.from_arrays(offsets, np.concatenate(found).astype(np.int32)))
                yield pa.RecordBatch.from_arrays(out, names=names)

    digests = [T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    schema = T.StructType([*rows.schema.fields[:-1], *digests, *[T.StructField("ids", T.ArrayType(T.IntegerType()))] * with_ids])
    return rows.mapInArrow(run, schema)
