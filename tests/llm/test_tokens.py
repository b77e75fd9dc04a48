"""Token files and the SentencePiece codec against their libraries."""

import hashlib
import zlib

import numpy as np
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from splitforge.llm import sp_codec, token_io
from splitforge.llm.queries import QUERIES, tokenizer_file

MODEL, BYTES = tokenizer_file("piece_bpe_32k.model"), tokenizer_file("byte_bpe_50k.json")
SP = sentencepiece.SentencePieceProcessor(model_file=MODEL)
HF = Tokenizer.from_file(BYTES)
TEXT = st.text(st.one_of(st.sampled_from("aeinrst  .,!\n\tÉß▁1—日"), st.characters(exclude_categories=["Cs"])), max_size=60)


@settings(max_examples=400, deadline=None)
@given(TEXT)
def test_codec_is_exact(text):
    own = sp_codec.codec(MODEL)
    ids = SP.encode(text, add_eos=True)
    assert own.encode(text).tolist() == ids
    assert own.decode_bytes(np.array(ids)).decode() == SP.decode(ids)


@settings(max_examples=400, deadline=None)
@given(TEXT)
def test_byte_ids_are_exact(text):
    assert token_io.tokenizer(BYTES).encode(text).tolist() == HF.encode(text, add_special_tokens=False).ids


@settings(max_examples=200, deadline=None)
@given(st.lists(st.one_of(st.integers(0, 300), st.integers(0, 2**32 - 1)), max_size=50))
def test_packing_round_trip(values):
    values = np.array(values, np.uint32)
    control, data = token_io.pack(values)
    assert len(control) == -(-len(values) // 4)
    assert (token_io.unpack(control, data, len(values)) == values).all()


def test_backtracking_leaves_dead_ends():
    own = sp_codec.codec(MODEL)
    for word in ("▁theandering", "▁unhappinessesly", "▁aaaaaaaaab", "abababababcab"):
        assert own.tokens(word) == own.merge(word)


def _sp_row(text):
    ids = SP.encode(text or "", add_eos=True)
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    return len(ids), sha(" ".join(map(str, ids))), sha(SP.decode(ids))


def test_codec_over_odd_rows(odd_docs, odd, no_docs):
    got = sp_codec.round_trip_digests(odd_docs, MODEL, keep=("source",)).collect()
    key = lambda x: str(x)
    assert sorted(((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in got), key=key) == sorted(((i, *_sp_row(t)) for i, t, *_ in odd), key=key)
    assert sp_codec.round_trip_digests(no_docs, MODEL).count() == 0


def test_codec_keeps_columns(odd_docs, odd):
    both = sp_codec.decode_documents(sp_codec.encode_documents(odd_docs, MODEL), MODEL)
    assert both.columns == [*odd_docs.columns, "ids", "decoded"]
    for r in both.where("text is not null and doc_id = 12").collect():
        assert r.decoded == r.text
    again = sp_codec.encode_documents(both, MODEL)  # clashing names are replaced
    assert again.columns.count("ids") == 1 and again.count() == len(odd)


def test_files_hold_all_ids_in_order(odd_docs, odd, no_docs):
    got = sorted(token_io.token_table(odd_docs, BYTES).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == sorted((i for i, *_ in odd), key=lambda i: (i is not None, i or 0))
    at = 0
    want = {}
    for i, t, *_ in odd:
        ids = np.array([*HF.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        want.setdefault(i, []).append((len(ids), zlib.crc32(ids.tobytes())))
    for r in got:
        assert r.start == at
        at += r.n_tokens
        want[r.doc_id].remove((r.n_tokens, r.ids_crc32))
    assert token_io.token_table(no_docs, BYTES).count() == 0


@pytest.mark.parametrize("name", ["op1_token_blocks", "op10_sentencepiece_codec"])
def test_queries(spark, sf, docs, name):
    got = {r.doc_id: r for r in QUERIES[name](spark, sf).collect()}
    start = 0
    for i, t in sorted((r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()):
        if name == "op1_token_blocks":
            ids = np.array([*HF.encode(t, add_special_tokens=False).ids, 0], "<u4")
            assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
            start += len(ids)
        else:
            assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == _sp_row(t)
