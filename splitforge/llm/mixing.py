"""Mixing sources to target weights, in DataFrame functions only.

Sources share the corpus by weight, none above a multiple of its own size
(the excess goes to the others by weight). A source's target is met by complete
epochs first; the rest by a weighted draw without replacement: each document gets
the key -ln(u) / quality, u from a digest of its id, and documents are
taken in key order until the budget is used.

The order is found without sorting a source in one task: keys fall in buckets, buckets in
groups of GROUP; a prefix sum over the groups' totals finds the group where the budget ends,
one over its buckets the bucket, and only that bucket is ordered by document.

A document's quality is a mean of native statistics of its text: share of letters, share of
different words, share of lines that end a sentence, nearness of the mean word length to five. Null text has size 0; null sources form
one source, the last; null or repeated ids are drawn like others (equal rows are
interchangeable); an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_PATTERN, materialise

WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
#: Documents of a key bucket on average; only one bucket a source is ordered by row.
BUCKET_ROWS = 512
#: Buckets of a group.
GROUP = 1024
#: Fixed value: the letters counted by the quality statistics.
LETTERS = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ"


def uniform(doc_id: Column) -> Column:
    """In (0, 1), from 52 bits of a digest of the id: the same on every run."""
    text = F.coalesce(doc_id.cast("string"), F.lit(""))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("double") + 0.5) / float(1 << 52)


def word_count(text: Column) -> Column:
    """Size of a text: its words; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def quality(text: Column) -> Column:
    """From 0.05 to 1; null text has the least."""
    chars, words = F.length(text), F.split(text, " ")
    letters = (chars - F.length(F.translate(text, LETTERS, ""))) / F.greatest(chars, F.lit(1))
    different = F.size(F.array_distinct(words)) / F.size(words)
    lines = chars - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1
    ends = F.regexp_count(text, F.lit("[.!?]\n")) + F.right(text, F.lit(1)).isin(".", "!", "?").cast("int")
    mean = (chars - F.size(words) + 1) / F.size(words)
    near = 1.0 / (1.0 + F.abs(mean - 5.0) / 5.0)
    return F.coalesce(F.greatest(F.lit(0.05), (2.0 * letters + different + 0.5 * (ends / lines) + near) / 4.5), F.lit(0.05))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """doc_id, source, size, source_size, target, epochs, drawn and taken (words the mix takes)."""
    base = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), (-F.log(uniform(F.col("doc_id"))) / quality(F.col("text"))).alias("key"))
    base = materialise(base, "mix")

    sources = base.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("source_rows"))
    in_order = Window.orderBy(F.col("source").asc_nulls_last())  # one row a source
    place = (F.row_number().over(in_order) - 1) % len(weights)
    sources = sources.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (place + 1).cast("int")).cast("double"))
    by_ratio = Window.orderBy(max_epochs * F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    after = by_ratio.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy(F.lit(1))
    cap = F.col("source_size") * float(max_epochs)
    sources = sources.withColumn("cap", cap).withColumn(
        "level",
        (F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after),
    )
    level = F.max(F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.col("level"))).over(everything)
    sources = sources.withColumn("target", F.coalesce(F.least(level * F.col("weight"), F.col("cap")), F.lit(0.0)))
    sources = sources.withColumn("epochs", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0))
    sources = sources.withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size"))
    buckets = F.greatest(F.lit(1), F.ceil(F.col("source_rows") / BUCKET_ROWS))
    sources = materialise(sources.select("source", "source_size", "target", "epochs", "rest", buckets.alias("buckets")), "sources")

    # A monotone map of the keys that spreads them over the source's buckets.
    bucket = F.least(F.col("buckets") - 1, F.floor(F.col("buckets") * (1.0 - F.exp(-0.7 * F.col("key")))))
    rows = base.join(sources.withColumnRenamed("source", "of"), F.col("source").eqNullSafe(F.col("of"))).drop("of")
    rows = rows.withColumn("bucket", bucket)
    # Written, so that the sums meet by (source, bucket) and only groups of them by source.
    sums = materialise(rows.groupBy("source", "bucket").agg(F.sum("size").alias("held"), F.max("rest").alias("most")), "buckets")
    group = F.floor(F.col("bucket") / GROUP)
    groups = sums.groupBy("source", group.alias("group")).agg(F.sum("held").alias("held"), F.max("most").alias("most"))
    upto = F.sum("held").over(Window.partitionBy("source").orderBy("group"))
    groups = groups.withColumn("first", upto - F.col("held")).where("first < most")
    groups = groups.groupBy(F.col("source").alias("of")).agg(F.max("group").alias("group"), F.max_by("first", "group").alias("before"))
    within = sums.withColumn("in_group", group).join(groups, F.col("source").eqNullSafe(F.col("of")) & (F.col("in_group") == F.col("group")))
    upto = F.sum("held").over(Window.partitionBy("source").orderBy("bucket"))
    within = within.withColumn("first", F.col("before") + upto - F.col("held")).where("first < most")
    edge = within.select("of", F.col("bucket").alias("edge"), "first")
    last = edge.groupBy("of").agg(F.max("edge").alias("edge"), F.max_by("first", "edge").alias("first"))
    last = materialise(last, "edges")  # a row a source: the planner sees its size and sends it, not the documents
    rows = rows.join(last, F.col("source").eqNullSafe(F.col("of")), "left").drop("of")
    at_edge = F.col("bucket") == F.coalesce(F.col("edge"), F.lit(-1))
    upto = F.sum("size").over(Window.partitionBy("source", "bucket").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0))
    drawn = (F.col("size") > 0) & (F.col("first") + upto - F.col("size") / 2.0 <= F.col("rest"))
    inside = rows.where(at_edge).withColumn("drawn", F.coalesce(drawn, F.lit(False)))
    others = rows.where(~at_edge).withColumn("drawn", F.coalesce((F.col("size") > 0) & (F.col("bucket") < F.col("edge")), F.lit(False)))
    taken = F.col("size") * (F.col("epochs") + F.col("drawn").cast("long"))
    return inside.unionByName(others).select(
        "doc_id", "source", "size", "source_size", "target", F.col("epochs").cast("int").alias("epochs"), "drawn", taken.cast("long").alias("taken")
    )


#: The same mix over the table ``documents`` in SQL.
ORACLE = r"""
WITH base AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size, length(text) AS chars, string_split(text, ' ') AS words,
    length(text) - length(translate(text, 'abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ', '')) AS letters,
    length(text) - length(replace(text, chr(10), '')) + 1 AS lines,
    len(regexp_extract_all(text, '[.!?]\n')) + CASE WHEN right(text, 1) IN ('.', '!', '?') THEN 1 ELSE 0 END AS ends
  FROM documents),
judged AS (
  SELECT doc_id, source, size, coalesce(greatest(0.05::DOUBLE, (2.0::DOUBLE * (letters::DOUBLE / greatest(chars, 1)) + len(list_distinct(words))::DOUBLE / len(words)
    + 0.5::DOUBLE * (ends::DOUBLE / lines) + 1.0::DOUBLE / (1.0::DOUBLE + abs((chars - len(words) + 1)::DOUBLE / len(words) - 5.0::DOUBLE) / 5.0::DOUBLE)) / 4.5::DOUBLE), 0.05::DOUBLE) AS quality
  FROM base),
keyed AS (
  SELECT doc_id, source, size,
    -ln((('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0) / quality AS key
  FROM judged),
sources AS (SELECT source, sum(size)::BIGINT AS source_size FROM keyed GROUP BY source),
weighed AS (
  SELECT *, [5, 2, 1][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1]::DOUBLE AS weight, source_size * 3.0::DOUBLE AS cap FROM sources),
levels AS (
  SELECT *, ((SELECT sum(source_size) FROM sources)::DOUBLE
      - coalesce(sum(cap) OVER (ORDER BY 3 * source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
    / sum(weight) OVER (ORDER BY 3 * source_size / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM weighed),
targets AS (
  SELECT source, source_size, least((SELECT max(level) FROM levels WHERE level * weight <= cap) * weight, cap) AS target FROM levels),
plan AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS epochs FROM targets),
ranked AS (
  SELECT k.doc_id, k.source, k.size, p.source_size, p.target, p.epochs, p.target - p.epochs * p.source_size AS rest,
    sum(k.size) OVER (PARTITION BY k.source ORDER BY key, doc_id, size ROWS UNBOUNDED PRECEDING) AS upto
  FROM keyed k JOIN plan p ON k.source IS NOT DISTINCT FROM p.source)
SELECT doc_id, source, size, source_size, target, epochs::INT AS epochs, size > 0 AND upto - size / 2.0::DOUBLE <= rest AS drawn,
  (size * (epochs + CASE WHEN size > 0 AND upto - size / 2.0::DOUBLE <= rest THEN 1 ELSE 0 END))::BIGINT AS taken
FROM ranked
"""
