"""Words made to collide under a sum of powers; hot keys; small bitmaps."""

import random

import numpy as np
import pytest
from tokenizers import Tokenizer

from splitforge.llm import common, ngram_join, substring_dedup, token_io
from splitforge.llm.queries import tokenizer_file

from . import brute

SCHEMA = "doc_id long, text string"


def parity_words(letters):
    """Two words whose letters follow the bit parity of their place, and its complement."""
    odd = [bin(k).count("1") % 2 for k in range(letters)]
    return "".join("ab"[x] for x in odd), "".join("ba"[x] for x in odd)


SIZES = (1024, 2048, 4096)


def test_word_hashes_tell_words_apart():
    words = [w for n in SIZES for w in parity_words(n)] + ["a" * n for n in range(1, 200)] + ["a\x00", "a", "a\x00\x00"]
    data = np.frombuffer(" ".join(words).encode(), np.uint8)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = ends - np.array([len(w) for w in words])
    for found in common.wide_word_hashes(data, starts, ends):
        assert len(set(found.tolist())) == len(set(words))


def test_token_cache_compares_chunks():
    path = tokenizer_file("byte_bpe_50k.json")
    library, own = Tokenizer.from_file(path), token_io.ByteTokenizer(path)
    for n in SIZES:
        for word in parity_words(n):
            for text in (word, f"x {word} y", f"{word}.{word}"):
                assert own.encode(text).tolist() == library.encode(text, add_special_tokens=False).ids


def test_token_cache_starts_anew(monkeypatch):
    monkeypatch.setattr(token_io, "CACHE_IDS", 50)
    monkeypatch.setattr(token_io, "CACHE_BYTES", 100)
    path = tokenizer_file("byte_bpe_50k.json")
    library, own = Tokenizer.from_file(path), token_io.ByteTokenizer(path)
    rng = random.Random(3)
    for _ in range(60):
        text = " ".join(rng.choice(["ab", "straße", "x" * 40, "日本語" * 9, "1,2", "a b"]) + str(rng.randint(0, 99)) for _ in range(30))
        assert own.encode(text).tolist() == library.encode(text, add_special_tokens=False).ids


@pytest.fixture(scope="module")
def parity_docs():
    around = [f"w{k}" for k in range(6)]
    long = [f"v{k}" for k in range(13)]
    rows = []
    for n in SIZES:
        for word in parity_words(n):
            rows.append((len(rows) + 1, " ".join([*around, word, *around])))
            rows.append((len(rows) + 1, " ".join([*long[:6], word, *long[7:]])))
    return rows


def test_joins_over_parity_words(spark, parity_docs):
    docs = spark.createDataFrame(parity_docs, SCHEMA)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.components(docs).collect()}
    assert got == brute.jaccard_components(parity_docs)
    assert len({c for _, c in got.values()}) == len(parity_docs)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.deduplicate(docs).collect()}
    assert got == brute.removed_windows(parity_docs)
    assert sum(r for _, r, _ in got.values()) == 0


def hot_rows(n=1500):
    """A passage in every document, one in a third, groups of near copies."""
    rng = random.Random(11)
    word = lambda: f"{rng.choice('abcdefgh')}{rng.randint(0, 4000)}"
    passage, other = [word() for _ in range(20)], [word() for _ in range(16)]
    base = [word() for _ in range(60)]
    rows = []
    for k in range(n):
        if k % 5 == 0:
            words = list(base)
            words[rng.randrange(60)] = word()
        else:
            words = [word() for _ in range(rng.randint(0, 30))] + passage + [word() for _ in range(rng.randint(0, 30))]
        if k % 3 == 0:
            words += other
        rows.append((n - k, " ".join(words)))
    return rows


def test_hot_windows_and_near_copies(spark, monkeypatch):
    rows = hot_rows()
    monkeypatch.setattr(substring_dedup, "SAMPLE", 4)  # so that frequent windows are found in so small a table
    docs = spark.createDataFrame(rows, SCHEMA).repartition(8)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.deduplicate(docs).collect()}
    assert got == brute.removed_windows(rows)
    monkeypatch.setattr(ngram_join, "PART_SETS", 16)
    monkeypatch.setattr(ngram_join, "CELL_SETS", 8)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.components(docs).collect()}
    assert got == brute.jaccard_components(rows)


def test_full_bitmaps_change_nothing(spark, monkeypatch):
    rows = hot_rows(400)
    docs = spark.createDataFrame(rows, SCHEMA).repartition(4)
    for module in (ngram_join, substring_dedup):
        monkeypatch.setattr(module, "BITMAP_LOG2", 12)
        monkeypatch.setattr(module, "BITMAP_MOST_LOG2", 12)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.components(docs).collect()}
    assert got == brute.jaccard_components(rows)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.deduplicate(docs).collect()}
    assert got == brute.removed_windows(rows)


def test_a_hot_key_is_sent_once_a_task():
    bits = common.Bits(4, 12)
    hot = np.uint64(99)

    def pairs():
        for k in range(50):
            keys = np.concatenate([np.arange(1000, dtype=np.uint64) + np.uint64(1000 * (k + 1)), np.full(1000, hot)])
            yield keys, np.arange(2000, dtype=np.uint64)

    old, common.KEY_PAIRS = common.KEY_PAIRS, 2000
    try:
        sent = [np.frombuffer(b, np.uint64) for batch in common.key_batches(pairs(), bits) for b in batch.column(1).to_pylist()]
    finally:
        common.KEY_PAIRS = old
    sent = np.concatenate(sent)
    assert (sent == hot).sum() == 2
    assert len(np.unique(sent)) == 50_001
