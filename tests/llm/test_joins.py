"""Joins, near-duplicates, search and components against brute force."""

import random

import numpy as np
import pytest

from splitforge.llm import ann, embed_dedup, ngram_join, substring_dedup
from splitforge.llm.components import connected_components
from splitforge.llm.queries import QUERIES

from .brute import find, jaccard_components, removed_windows


def _texts(docs):
    return [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(45)] + [(100, k) for k in range(101, 140)] + [(200 + k, 201 + k) for k in range(30)] + [(7, 7), (None, 3)]
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    edges = [(a, b) for a, b in edges if a is not None and a != b]
    parent = {x: x for e in edges for x in e}
    for a, b in edges:
        a, b = find(parent, a), find(parent, b)
        parent[max(a, b)] = min(a, b)
    assert got == {x: find(parent, x) for x in parent}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_jaccard_query(spark, sf, docs):
    want = jaccard_components(_texts(docs))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in QUERIES["op6_ngram_components"](spark, sf).collect()}
    assert got == want
    assert sum(c != i for i, (_, c) in want.items()) > 0


def test_jaccard_odd_rows(odd_docs, odd, no_docs):
    known = {i: t for i, t, *_ in odd if i is not None and i != 15}
    want = jaccard_components(known.items())
    got = [r for r in ngram_join.components(odd_docs).collect()]
    assert len(got) == len(odd)
    for r in got:
        if r.doc_id in known:
            assert (r.n_shingles, r.component_id) == want[r.doc_id]
        elif r.doc_id is None:
            assert r.component_id is None
    assert {r.component_id for r in got if r.doc_id in (1, 2, 3)} == {1}
    assert ngram_join.components(no_docs).count() == 0


def _group(n, rng, base, edits):
    out = []
    for _ in range(n):
        w = list(base)
        for _ in range(edits):
            w[rng.randrange(len(w))] = f"e{rng.randint(0, 10**6)}"
        out.append(" ".join(w))
    return out


def test_jaccard_large_groups(spark, monkeypatch):
    """Groups far larger than a part: all its links must be found although parts never meet."""
    monkeypatch.setattr(ngram_join, "PART_SETS", 12)
    monkeypatch.setattr(ngram_join, "PART_PIVOTS", 2)
    rng = random.Random(4)
    words = [f"w{k}" for k in range(300)]
    base, other = [rng.choice(words) for _ in range(80)], [rng.choice(words) for _ in range(90)]
    texts = _group(90, rng, base, 2) + _group(60, rng, other, 1) + [" ".join(base[:60] + [rng.choice(words) for _ in range(200)]) for _ in range(40)]
    texts += [" ".join(base[:70] + other[k % 5 : 20]) for k in range(15)]
    rng.shuffle(texts)
    docs = list(enumerate(texts))
    want = jaccard_components(docs)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.components(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == want


def test_tree_finds_all_links():
    rng = random.Random(6)
    for _ in range(60):
        sets = [np.array(sorted(rng.sample(range(18), rng.randint(1, 14))), np.uint64) for _ in range(14)]
        percent = rng.choice([50, 80])
        parent, want = list(range(14)), list(range(14))
        for a, b in ngram_join.tree_links(sets, percent):
            shared = len(np.intersect1d(sets[a], sets[b]))
            assert 100 * shared >= percent * (len(sets[a]) + len(sets[b]) - shared)
            x, y = find(parent, a), find(parent, b)
            parent[max(x, y)] = min(x, y)
        for a in range(14):
            for b in range(a):
                shared = len(np.intersect1d(sets[a], sets[b]))
                if 100 * shared >= percent * (len(sets[a]) + len(sets[b]) - shared):
                    x, y = find(want, a), find(want, b)
                    want[max(x, y)] = min(x, y)
        assert [find(parent, k) for k in range(14)] == [find(want, k) for k in range(14)]


def test_substring_query(spark, sf, docs):
    want = removed_windows(_texts(docs))
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in QUERIES["op8_reference_parse"](spark, sf).collect()}
    assert got == want
    assert sum(n for _, n, _ in want.values()) > 0


def test_substring_odd_rows(odd_docs, odd, no_docs):
    known = {i: t for i, t, *_ in odd if i is not None and i != 15}
    want = removed_windows(known.items())
    got = substring_dedup.deduplicate(odd_docs, with_text=True).collect()
    assert len(got) == len(odd)
    for r in got:
        if r.doc_id in known:
            assert (r.n_words, r.n_removed, r.kept_sha256) == want[r.doc_id], r.doc_id
        elif r.doc_id is None:
            assert r.n_removed == 0
    ten = next(r for r in got if r.doc_id == 11)
    assert [(f.start, f.words, f.of) for f in ten.factors] == [(0, 30, 10)]
    assert substring_dedup.deduplicate(no_docs).count() == 0


def test_factors_follow_the_reference():
    at, of, place = np.array([3, 4, 5, 9, 10, 11]), np.array([1, 1, 2, 2, 2, 2]), np.array([7, 8, 0, 4, 5, 9])
    assert substring_dedup.parse(at, of, place, 13) == [(3, 14, 1, 7), (5, 13, 2, 0), (9, 14, 2, 4), (11, 13, 2, 9)]


def _vectors(rng, n=150, dims=64):
    base = rng.normal(size=(n, dims))
    base[20:60] = base[20] + rng.normal(size=(40, dims)) * 0.1
    base[70:80] = base[70]
    return base.astype(np.float32)


def _odd_vectors(x):
    rows = [(k, [float(v) for v in r]) for k, r in enumerate(x)]
    return [*rows, (900, None), (901, [0.0] * 64), (902, [1.0] * 63 + [float("nan")]), (903, [None] * 64), (904, []), (905, [1.0, 2.0]), (None, rows[1][1]), (70, rows[70][1])]


def test_embedding_links(spark):
    rng = np.random.default_rng(3)
    x = _vectors(rng)
    table = spark.createDataFrame(_odd_vectors(x), "vec_id long, embedding array<float>")
    got = embed_dedup.link(table, block_rows=32).collect()
    assert len(got) == len(_odd_vectors(x))
    unit = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    near = unit @ unit.T >= 0.95
    np.fill_diagonal(near, False)
    parent = list(range(len(x)))
    for a, b in zip(*np.nonzero(near), strict=True):
        a, b = find(parent, int(a)), find(parent, int(b))
        parent[max(a, b)] = min(a, b)
    for r in got:
        if r.vec_id is not None and r.vec_id < 900:
            assert (r.n_links, r.component_id) == (near[r.vec_id].sum(), find(parent, r.vec_id))
        else:
            assert r.n_links == 0 and r.component_id == r.vec_id
        assert r.kept == (r.vec_id == r.component_id or r.vec_id is None)
    assert embed_dedup.link(table.limit(0)).count() == 0


def test_lengths_are_compared_apart(spark):
    """Five vectors of three components, two equal and a near one of two, one alone of four."""
    rng = np.random.default_rng(4)
    rows = [(k, rng.normal(size=3).tolist()) for k in range(5)] + [(10, [1.0, 2.0]), (11, [1.0, 2.0]), (12, [1.0, 2.1]), (20, [1.0, 0.0, 0.0, 0.0])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {r.vec_id: r for r in embed_dedup.link(table).collect()}
    units = {k: np.array(v) / np.linalg.norm(v) for k, v in rows}
    for k, v in rows:
        near = [j for j, w in rows if j != k and len(w) == len(v) and units[j] @ units[k] >= 0.95]
        assert got[k].n_links == len(near), k
    assert [got[k].component_id for k in (10, 11, 12, 20)] == [10, 10, 10, 20]
    for most in (16, 1):  # with orderings of their own, and searched whole
        ann.MOST_CURVES, old = most, ann.MOST_CURVES
        found = ann.search(table, "vec_id % 10 = 0").collect()
        ann.MOST_CURVES = old
        for k, v in rows:
            if k % 10 == 0:
                others = sorted((float(np.linalg.norm(np.subtract(w, v))), j) for j, w in rows if j != k and len(w) == len(v))
                mine = sorted((r for r in found if r.query_id == k), key=lambda r: r.rank)
                assert [(r.score, r.vec_id) for r in mine] == others


def test_nearest_rows_are_exact():
    rng = np.random.default_rng(9)
    own, asked = rng.normal(size=(500, 8)), rng.normal(size=(70, 8))
    own[100:300] = own[0] * (1 + 1e-13 * rng.integers(0, 3, (200, 1)))  # ties that products cannot tell apart
    asked[:20] = own[0]
    own[499] *= 1e160
    ids = rng.permutation(500)
    for most in (499, 500):
        q, at, d = ann.nearest_rows(own[:most], ids[:most], asked, ids[:70], 10)
        for k in range(70):
            exact = np.sqrt(((own[:most] - asked[k]) ** 2).sum(1))
            want = sorted((x, i) for x, i in zip(exact.tolist(), ids[:most].tolist(), strict=True) if i != ids[k])[:10]
            assert [(x, i) for a, i, x in zip(q, at, d, strict=True) if a == ids[k]] == want


def test_search_with_many_ranges(spark, monkeypatch):
    """Clustered vectors, 64 ranges and a narrow window; pieces of few queries."""
    rng = np.random.default_rng(12)
    centres = rng.normal(size=(40, 16)) * 3
    x = centres[rng.integers(0, 40, 4000)] + rng.normal(size=(4000, 16)) * 0.2
    monkeypatch.setattr(ann, "QUERY_ROWS", 8)
    table = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = ann.search(table, "vec_id % 50 = 0", part_rows=4000 // 64, window=1 / 32).collect()
    hits = 0
    for q in range(0, 4000, 50):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        mine = {r.vec_id for r in got if r.query_id == q}
        assert len(mine) == 10
        hits += len(mine & set(np.argsort(d, kind="stable")[:10].tolist()))
    assert hits / 800 >= 0.9


def test_codes_estimate_without_bias():
    rng = np.random.default_rng(8)
    x = rng.normal(size=(400, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    turn = embed_dedup.rotation(64)
    assert np.allclose(turn @ turn.T, np.eye(64))
    _, codes, factor, width = embed_dedup.encode(x, turn, 0.95)
    error = embed_dedup.estimates(codes, factor, x @ turn.T) - x @ x.T
    off = error[~np.eye(len(x), dtype=bool)]
    assert abs(off.mean()) < 0.01
    y = 0.96 * x + np.sqrt(1 - 0.96**2) * np.roll(x, 1, 0)
    y /= np.linalg.norm(y, axis=1, keepdims=True)
    close = (x * y).sum(1) >= 0.95
    est = np.diag(embed_dedup.estimates(codes, factor, y @ turn.T))
    assert (est[close] + width[close] >= 0.95).all()


def test_hilbert_curve_is_a_walk():
    cells = np.array([[i, j, k] for i in range(8) for j in range(8) for k in range(8)])
    keys = ann.hilbert_keys(cells, 3)
    assert sorted(keys.tolist()) == list(range(512))
    assert np.abs(np.diff(cells[np.argsort(keys)], axis=0)).sum(1).max() == 1


def test_search_recall(spark):
    table = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    rows = table.collect()
    x = np.array([r.embedding for r in rows], float)
    ids = np.array([r.vec_id for r in rows])
    hits = total = 0
    found = {}
    for r in QUERIES["op3_curve_neighbours"](spark, "/root/testdata/sf0.1").collect():
        found.setdefault(r.query_id, []).append(r)
    for q in np.flatnonzero(ids % 100 == 0):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        best = ids[np.lexsort((ids, d))[:10]].tolist()
        got = sorted(found[ids[q]], key=lambda r: r.rank)
        assert [r.rank for r in got] == list(range(1, 11))
        assert [r.score for r in got] == sorted(r.score for r in got)
        place = {i: k for k, i in enumerate(ids.tolist())}
        assert all(r.score == pytest.approx(d[place[r.vec_id]], abs=1e-12) for r in got)
        hits += len({r.vec_id for r in got} & set(best))
        total += 10
    assert hits / total >= 0.9


def test_search_odd_rows(spark):
    x = _vectors(np.random.default_rng(5), 120)
    x[:] = np.where(np.arange(120)[:, None] < 90, x[0], x)  # most are copies
    table = spark.createDataFrame(_odd_vectors(x), "vec_id long, embedding array<float>")
    got = ann.search(table, "vec_id % 50 = 0", part_rows=16).collect()
    zero = sorted((r for r in got if r.query_id == 0), key=lambda r: r.rank)
    assert [r.score for r in zero] == [0.0] * 10
    assert all(r.vec_id != 0 for r in zero)
    assert {r.query_id for r in got} == {0, 50, 100}
    assert ann.search(table.limit(0)).count() == 0
    few = ann.search(table.where("vec_id < 3"), "vec_id = 0").collect()
    assert [(r.rank, r.vec_id) for r in sorted(few, key=lambda r: r.rank)] == [(1, 1), (2, 2)]
