"""N-gram Jaccard join of documents with a prefix tree.

A document's set holds its distinct shingles as 64-bit numbers whose top bits say how often
they occur, so ascending order is a global order: those of one set before shared ones.
Two sets of Jaccard >= t share one of their first n - ceil(t n) + 1 numbers.

1. One pass counts shingles in a sketch of fixed size (classes) and digests each set:
   equal sets become one.
2. Which shingles two sets hold is looked up, for a fixed share of all shingles, by dealing them
   to blocks; a bitmap of fixed size brings it back (false hits only add work). Most sets hold enough
   shingles of their own to have no shared one among their first: they link with nothing.
3. Sets that share a number meet in the block of that number's smallest holder. Large
   blocks are cut in parts that share a few members; each part's sets form a tree
   whose paths are shared beginnings, and a set walks it with the overlap so far,
   leaving subtrees whose remaining lengths cannot reach the required overlap. Pairs
   already connected are skipped, so a group of near copies costs links, not pairs.
4. Members that the parts' links leave outside their block's largest component are
   compared with all parts of sizes within the bound, so no link is lost.

Only connections are returned. Empty texts link with nothing; a null id is kept with
a null component; equal ids are one document of several texts, linked by each of them; any size is whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Bits, key_batches, lower_ascii, materialise, mix64, shared_keys_bitmap, signed, steady, text_chunks, window_hashes, window_owner, word_hashes, word_spans
from .components import connected_components

#: Counters of the frequency sketch; bits of the bitmap at least and at most.
SKETCH_LOG2, BITMAP_LOG2, BITMAP_MOST_LOG2 = 18, 27, 30
SKETCH_BLOCK = 4096
#: Share of all shingles whose sharing is looked up. A set's first n - ceil(t n) + 1 numbers lie among
#: them unless it is short or largely shared; those of short sets are looked up as well.
REGION = 0.32
#: Sets of a part that one task compares at once.
PART_SETS = 256
#: Members that all parts of a block share.
PART_PIVOTS = 6
#: Members of either side of a cell, where those that the parts left apart are compared again.
CELL_SETS = 128


def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of each document, ascending, and the count before each document."""
    docs = len(offsets) - 1
    starts, ends, before = word_spans(data, offsets)
    words = word_hashes(lower_ascii(data), starts, ends)
    grams, owner = window_hashes(words, size), window_owner(before, size, len(words))
    grams, owner = grams[owner >= 0], owner[owner >= 0]
    counts = np.diff(before)
    short = np.flatnonzero((counts > 0) & (counts < size))
    if len(short):
        whole = [mix64(window_hashes(words[before[d] : before[d + 1]], int(counts[d])) + np.uint64(7))[0] for d in short]
        grams, owner = np.concatenate([grams, np.array(whole, np.uint64)]), np.concatenate([owner, short])
    order = np.lexsort((grams, owner))
    grams, owner = grams[order], owner[order]
    new = np.ones(len(grams), bool)
    new[1:] = (grams[1:] != grams[:-1]) | (owner[1:] != owner[:-1])
    grams, owner = grams[new], owner[new]
    return grams, np.searchsorted(owner, np.arange(docs + 1))


def _digests(grams: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit digests of each set."""
    out = []
    for salt in (1, 2):
        total = np.zeros(len(grams) + 1, np.uint64)
        np.cumsum(mix64(grams ^ mix64(np.full(1, salt, np.uint64))), out=total[1:])
        out.append(mix64(total[before[1:]] - total[before[:-1]] + np.diff(before).astype(np.uint64)))
    return out[0], out[1]


def _profile(docs: DataFrame, size: int) -> DataFrame:
    """A row (doc_id, d1, d2, n) for each document, and rows (block, counts) of the sketch."""
    names = ["doc_id", "d1", "d2", "n", "block", "counts"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketch = np.zeros(1 << SKETCH_LOG2, np.uint32)
        for batch in steady(batches):
            for row, end, data, offsets in text_chunks(batch):
                grams, before = shingle_sets(data, offsets, size)
                sketch += np.bincount(grams >> np.uint64(64 - SKETCH_LOG2), minlength=len(sketch)).astype(np.uint32)
                first, second = _digests(grams, before)
                rows = end - row
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0)[row:end], signed(first), signed(second), pa.array(np.diff(before), pa.int64()), pa.nulls(rows, pa.int32()), pa.nulls(rows, pa.binary())],
                    names=names,
                )
        most = int(sketch.max(initial=0))
        parts = sketch.astype(np.uint8 if most < 1 << 8 else np.uint16 if most < 1 << 16 else np.uint32).reshape(-1, SKETCH_BLOCK)  # as narrow as it may be
        used = np.flatnonzero(parts.any(1))
        nothing = pa.nulls(len(used), pa.int64())
        yield pa.RecordBatch.from_arrays(
            [nothing, nothing, nothing, nothing, pa.array(used, pa.int32()), pa.array([parts[k].tobytes() for k in used], pa.binary())], names=names
        )

    return docs.mapInArrow(run, "doc_id long, d1 long, d2 long, n long, block int, counts binary")


def _frequency_classes(rows: DataFrame) -> np.ndarray:
    """Class 0..63 of each sketch counter: 0 near the mean, then by powers of sqrt 2."""

    def add(key: tuple, table: pa.Table) -> pa.Table:
        kinds = {SKETCH_BLOCK * k: np.dtype(f"u{k}") for k in (1, 2, 4)}
        total = np.zeros(SKETCH_BLOCK, np.int64)
        for x in table.column("counts").to_pylist():
            total += np.frombuffer(x, kinds[len(x)])
        return pa.table({"block": pa.array([key[0].as_py()], pa.int32()), "counts": pa.array([total.tobytes()], pa.binary())})

    sketch = np.zeros(1 << SKETCH_LOG2, np.int64)
    for row in rows.groupBy("block").applyInArrow(add, "block int, counts binary").toLocalIterator():
        sketch[row.block * SKETCH_BLOCK : (row.block + 1) * SKETCH_BLOCK] = np.frombuffer(row.counts, np.int64)
    usual = np.median(sketch)
    excess = (sketch - usual) / (4.0 * np.sqrt(usual + 1.0) + 4.0)
    return np.where(excess <= 1, 0, np.clip(np.ceil(2 * np.log2(np.maximum(excess, 1))), 1, 63)).astype(np.uint64)


def _region(grams: np.ndarray) -> np.ndarray:
    """Whether a shingle is among those whose sharing is looked up (a fixed share of all)."""
    return mix64(grams + np.uint64(5)) < np.uint64(int(REGION * 2**64))


def _ordered(grams: np.ndarray, before: np.ndarray, classes: np.ndarray, shared: Bits | None) -> tuple[np.ndarray, np.ndarray]:
    """The sets as numbers in the global order: looked up and held by one set only; looked up
    and held by several, the rarer classes first; the rest. ``shared`` None: all count as held by one."""
    region = _region(grams)
    rank = np.where(region, np.uint64(0), np.uint64(127))
    if shared is not None:
        held = np.flatnonzero(region)
        held = held[shared.has(grams[held])]
        rank[held] = np.uint64(1) + classes[grams[held] >> np.uint64(64 - SKETCH_LOG2)]
    keys = (rank << np.uint64(57)) | (mix64(grams) >> np.uint64(7))
    owner = np.repeat(np.arange(len(before) - 1), np.diff(before))
    order = np.lexsort((keys, owner))
    return keys[order], order


def needed(n: np.ndarray | int, percent: int) -> np.ndarray | int:
    """Least overlap of a set of n with any set it links to."""
    return -(-n * percent // 100)


class Tree:
    """Ordered sets by shared beginnings. A node is [tokens, set number or -1, least size, largest size, most below, children]."""

    def __init__(self, percent: int):
        self.percent = percent
        self.root: list = [np.zeros(0, np.uint64), -1, 1 << 60, 0, 0, {}]

    def add(self, tokens: np.ndarray, number: int) -> None:
        n, at, node = len(tokens), 0, self.root
        while True:
            node[2], node[3], node[4] = min(node[2], n), max(node[3], n), max(node[4], n - at)
            if at == n:
                node[1] = number
                return
            child = node[5].get(tokens[at])
            if child is None:
                node[5][tokens[at]] = [tokens[at:], number, n, n, 0, {}]
                return
            seg = child[0]
            size = min(len(seg), n - at)
            differ = np.flatnonzero(seg[:size] != tokens[at : at + size])
            same = int(differ[0]) if len(differ) else size
            if same < len(seg):  # split the segment
                lower = [seg[same:], child[1], child[2], child[3], child[4], child[5]]
                child = [seg[:same], -1, lower[2], lower[3], lower[4] + len(lower[0]), {lower[0][0]: lower}]
                node[5][tokens[at]] = child
            node, at = child, at + same

    def links(self, tokens: np.ndarray, skip, take) -> None:
        """Call take(number) for sets with enough overlap; skip(number) says which not to look at."""
        n, t = len(tokens), self.percent
        low, high = needed(n, t), n * 100 // t
        todo = [(child, 0, 0) for child in self.root[5].values()]
        while todo:
            node, overlap, depth = todo.pop()
            if node[3] < low or node[2] > high:
                continue
            leaf = not node[5]
            if leaf and skip(node[1]):
                continue
            seg = node[0]
            least = -(-(n + max(node[2], low)) * t // (100 + t))
            at = np.searchsorted(tokens, seg)
            at[at == n] = n - 1
            overlap += int((tokens[at] == seg).sum())
            depth += len(seg)
            left = n - int(np.searchsorted(tokens, seg[-1], "right"))
            if overlap + min(left, node[4]) < least:
                continue
            if node[1] >= 0 and overlap * (100 + t) >= t * (n + depth) and not skip(node[1]):
                take(node[1])
            todo += [(child, overlap, depth) for child in node[5].values()]


def _find(parent: list[int], k: int) -> int:
    while parent[k] != k:
        parent[k] = parent[parent[k]]
        k = parent[k]
    return k


def tree_links(sets: list[np.ndarray], percent: int, labels: list[int] | None = None, queries: list[bool] | None = None) -> list[tuple[int, int]]:
    """Links (by position) that connect all linked sets; pairs already connected are left out.

    ``labels``: sets of equal label count as connected. ``queries``: such sets are compared with
    the others, not with each other.
    """
    parent = list(range(len(sets)))
    if labels is not None:
        seen: dict[int, int] = {}
        parent = [seen.setdefault(x, k) for k, x in enumerate(labels)]
    out: list[tuple[int, int]] = []
    tree = Tree(percent)
    if queries is None:
        turn = [(k, True, True) for k in np.argsort([len(s) for s in sets], kind="stable").tolist()]
    else:
        turn = [(k, False, True) for k in range(len(sets)) if not queries[k]] + [(k, True, False) for k in range(len(sets)) if queries[k]]
    for k, ask, put in turn:
        if ask:
            def take(j: int, k: int = k) -> None:
                a, b = _find(parent, j), _find(parent, k)
                if a != b:
                    parent[max(a, b)] = min(a, b)
                    out.append((j, k))

            tree.links(sets[k], lambda j, k=k: _find(parent, j) == _find(parent, k), take)
        if put:
            tree.add(sets[k], k)
    return out


def _part_edges(rows: DataFrame, percent: int) -> DataFrame:
    """Edges (a, b) of the parts in ``rows`` (block, part, set_id, label, query, tokens)."""

    def one(key: tuple, table: pa.Table) -> pa.Table:
        ids, labels, queries = (table.column(c).to_pylist() for c in ("set_id", "label", "query"))
        sets = [np.frombuffer(x, np.uint64) for x in table.column("tokens").to_pylist()]
        known = None if labels[0] is None else labels
        asked = None if queries[0] is None else queries
        found = tree_links(sets, percent, known, asked)
        # Stars around the least set of each group, which the components settle soonest from.
        parent = list(range(len(ids)))
        for j, k in found:
            j, k = _find(parent, j), _find(parent, k)
            low, high = (j, k) if ids[j] < ids[k] else (k, j)
            parent[high] = low
        linked = sorted({k for pair in found for k in pair})
        edges = [(ids[k], ids[r]) for k in linked if (r := _find(parent, k)) != k]
        return pa.table({"a": pa.array([a for a, _ in edges], pa.int64()), "b": pa.array([b for _, b in edges], pa.int64())})

    return rows.groupBy("block", "part").applyInArrow(one, "a long, b long")


def _rest(labelled: DataFrame, outside: DataFrame, sets: DataFrame) -> DataFrame:
    """Parts that compare the members outside a block's largest component with all its members of near sizes;
    those outside are held by a part too, so they meet each other once.

    Both sides are cut: each cell of held and asking members is a part of its own, of bounded size.
    """
    near = outside.select("block", "set_id", "label", F.explode(F.array(*[F.col("step") + k for k in (-1, 0, 1)])).alias("step"))
    cuts = labelled.groupBy("block", "step").agg(F.ceil(F.count("*") / CELL_SETS).alias("parts"))
    cuts = cuts.join(near.groupBy("block", "step").agg(F.ceil(F.count("*") / CELL_SETS).alias("askers")), ["block", "step"])
    cuts = materialise(cuts, "cells")  # so that the joins may split a large block
    one_of = lambda n: F.pmod(F.xxhash64("set_id", F.lit(1)), F.col(n))
    all_of = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    held = labelled.select("block", "step", "set_id", "label").join(cuts, ["block", "step"]).withColumn("part", one_of("parts"))
    held = held.select("*", all_of("askers").alias("asker"), F.lit(False).alias("query"))
    asked = near.join(cuts, ["block", "step"]).withColumn("asker", one_of("askers"))
    asked = asked.select("*", all_of("parts").alias("part"), F.lit(True).alias("query"))
    names = ["block", "set_id", "label", "query", F.xxhash64("step", "part", "asker").alias("part")]
    rows = held.select(*names).union(asked.select(*names))
    return rows.join(sets.select("set_id", "tokens"), "set_id").select("block", "part", "set_id", "label", "query", "tokens")


def components(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of ``docs`` (doc_id, text)."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    profile = materialise(_profile(docs, size), "shingles")
    classes = _frequency_classes(profile.where("block is not null").select("block", "counts"))
    sent = spark.sparkContext.broadcast(classes)  # one number a counter
    profile = profile.where("block is null").select("doc_id", "d1", "d2", "n")
    total = profile.agg(F.sum("n")).first()[0] or 0
    blocks = 64
    while blocks < total // (1 << 23):
        blocks *= 2
    bits_log2 = min(max(BITMAP_LOG2, int(total).bit_length() - 4), max(BITMAP_LOG2, BITMAP_MOST_LOG2))
    layout = Bits(blocks, bits_log2, np.zeros(0, np.uint8))

    def prefix(n: np.ndarray, owner: np.ndarray, before: np.ndarray) -> np.ndarray:
        return np.arange(len(owner)) - before[owner] < (n - needed(n, percent) + 1)[owner]

    def lookups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """All shingles of the region, and those after them that a short set's prefix needs."""
        def pairs() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            for _, _, data, offsets in (chunk for batch in steady(batches) for chunk in text_chunks(batch)):
                grams, before = shingle_sets(data, offsets, size)
                first, _ = _digests(grams, before)
                n = np.diff(before)
                owner = np.repeat(np.arange(len(n)), n)
                keys, order = _ordered(grams, before, sent.value, None)
                use = (keys < np.uint64(1 << 57)) | prefix(n, owner, before)
                yield grams[order][use], first[owner[use]]

        yield from key_batches(pairs(), layout)

    shared_bits = shared_keys_bitmap(docs.mapInArrow(lookups, "block int, keys binary, owners binary"), blocks, bits_log2)
    hits = spark.sparkContext.broadcast(shared_bits)  # 2**BITMAP_MOST_LOG2 bits at most

    def candidates(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Sets with a shared shingle among their first ones."""
        for batch in steady(batches):
            ids = batch.column(0)
            for row, _, data, offsets in text_chunks(batch):
                grams, before = shingle_sets(data, offsets, size)
                first, second = _digests(grams, before)
                n = np.diff(before)
                owner = np.repeat(np.arange(len(n)), n)
                keys, order = _ordered(grams, before, sent.value, hits.value)
                at = np.flatnonzero(prefix(n, owner, before) & (keys >= np.uint64(1 << 57)))
                at = at[(keys[at] < np.uint64(127 << 57)) | hits.value.has(grams[order[at]])]
                shared = np.bincount(owner[at], minlength=len(n))
                cut = np.cumsum(shared) - shared
                use = np.flatnonzero(shared)
                yield pa.RecordBatch.from_arrays(
                    [
                        ids.take(pa.array(row + use)), signed(first[use]), signed(second[use]), pa.array(n[use], pa.int64()),
                        pa.array([keys[at[cut[k] : cut[k] + shared[k]]].view(np.int64).tolist() for k in use], pa.list_(pa.int64())),
                        pa.array([keys[before[k] : before[k + 1]].tobytes() for k in use], pa.binary()),
                    ],
                    names=["doc_id", "d1", "d2", "n", "shared", "tokens"],
                )

    found = materialise(docs.mapInArrow(candidates, "doc_id long, d1 long, d2 long, n long, shared array<long>, tokens binary").where("doc_id is not null"), "candidates")
    # One row for each distinct set, by both digests; its least document is its number, so that a component's least
    # number is its least document. Equal sets are one before they are sent.
    sets = found.groupBy("d1", "d2", "n").agg(F.min("doc_id").alias("set_id"), F.first("shared").alias("shared"), F.first("tokens").alias("tokens"))
    sets = materialise(sets, "sets")
    # Sets meet where they share a number and their sizes allow a link: sizes differ by one step at most.
    step = F.floor(F.log(F.col("n").cast("double")) / float(np.log(100.0 / percent) + 1e-9))
    keys = sets.withColumn("step", F.explode(F.array(step, step + 1))).select("set_id", "step", F.explode("shared").alias("token"))
    holders = keys.groupBy("token", "step").agg(F.min("set_id").alias("block"), F.max("set_id").alias("most")).where("block < most")
    holders = materialise(holders, "holders")  # so that the join may split a frequent number
    members = keys.join(holders, ["token", "step"]).select("block", "set_id").distinct()
    members = materialise(members, "members")
    counts = members.groupBy("block").agg(F.count("*").alias("sets")).where(F.col("sets") > PART_SETS)
    counts = materialise(counts, "blocks")  # large blocks only; the others are one part

    parts = F.ceil(F.col("sets") / PART_SETS)
    draw = F.pmod(F.xxhash64("set_id"), F.lit(1 << 40))
    dealt = members.join(counts, "block", "left").withColumn("parts", F.coalesce(parts, F.lit(1).cast("long")))
    pivot = (F.col("parts") > 1) & (F.pmod(draw, F.col("sets")) < PART_PIVOTS)
    places = F.when(pivot, F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).otherwise(F.array(F.pmod(F.floor(draw / 1024), F.col("parts"))))
    dealt = dealt.select("block", "set_id", F.explode(places).alias("part"))
    nothing = [F.lit(None).cast("long").alias("label"), F.lit(None).cast("boolean").alias("query")]
    rows = dealt.join(sets.select("set_id", "tokens"), "set_id").select("block", "part", "set_id", *nothing, "tokens")
    edges = materialise(_part_edges(rows, percent), "links")

    # What the parts of large blocks left outside their block's largest component.
    labels = materialise(connected_components(edges), "components")
    if not counts.isEmpty():
        large = members.join(counts, "block", "left_semi").join(labels.withColumnRenamed("node", "set_id"), "set_id", "left")
        large = large.select("block", "set_id", F.coalesce("component", "set_id").alias("label")).join(sets.select("set_id", "n"), "set_id")
        labelled = materialise(large.withColumn("step", step).drop("n"), "labelled")
        most = labelled.groupBy("block", "label").agg(F.count("*").alias("rows")).groupBy("block").agg(F.max_by("label", F.struct("rows", "label")).alias("main"))
        outside = materialise(labelled.join(most, "block").where("label <> main").drop("main"), "outside")
        if not outside.isEmpty():
            more = materialise(_part_edges(_rest(labelled, outside, sets), percent), "links")
            if not more.isEmpty():
                labels = connected_components(labels.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))
    of_set = profile.where("n > 0 and doc_id is not null").groupBy("d1", "d2", "n").agg(F.min("doc_id").alias("node"))
    of_set = of_set.join(labels, "node", "left").select("d1", "d2", "n", F.coalesce("component", "node").alias("component_id"))
    of_set = materialise(of_set, "classes")  # so that the join may split a set of many copies
    out = profile.join(of_set, ["d1", "d2", "n"], "left")
    alone = F.when((F.col("n") > 0) & F.col("doc_id").isNotNull(), F.col("component_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), alone.alias("component_id"))


#: The same components over the table ``documents`` in SQL.
ORACLE = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS gram FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 3, 2))) AS i FROM words WHERE len(w) > 0)),
sizes AS (SELECT doc_id, count(*) AS n FROM sets GROUP BY 1),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM sets a JOIN sets b ON a.gram = b.gram AND a.doc_id < b.doc_id GROUP BY 1, 2),
half AS (SELECT a, b FROM pairs JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * common >= 80 * (x.n + y.n - common)),
links AS (SELECT a, b FROM half UNION ALL SELECT b, a FROM half),
reach AS (SELECT doc_id AS a, doc_id AS c FROM documents UNION SELECT l.a, r.c FROM reach r JOIN links l ON l.b = r.a)
SELECT d.doc_id, coalesce(any_value(n), 0)::BIGINT AS n_shingles, min(c) AS component_id
FROM documents d LEFT JOIN sizes s ON s.doc_id = d.doc_id JOIN reach r ON r.a = d.doc_id GROUP BY d.doc_id
"""
