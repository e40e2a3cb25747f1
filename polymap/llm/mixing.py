"""Mixing sources to target weights; DataFrame functions only.

Each document has a hash-random key. The keys of a source are cut into equal ranges (buckets), which sorts
a source as a range partitioning would, with no sampling pass: the sums of the buckets give the prefix sum
at the start of each, and only the one bucket in which a source's budget ends is sorted. So a source of any
size is spread over all buckets, and the cut is exact: the document at the cut gives a part of its words.
A budget above the source's size takes whole epochs first.

Targets: the sources share `share` of all words by their weights; none gets more than `most` times its own
size, and what is above is shared again by weight until none is above. As the ratio of limit to weight
decides which source is cut first, one pass over the sources in the order of that ratio finds the level.

Defined cases: null and empty texts have size 0 and take 0; a null source is a source of its own, last in
order; the key is of the doc_id (null as empty), the text and, in mix(), the number among equal rows, so a hot
doc_id or repeated row is spread over the buckets; an empty table gives an empty result; other columns are
ignored by mix() and pass through take().
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import WORD_PATTERN, durable, numbered_equals

WEIGHTS = (5, 2, 1)  # of the sources by code point, repeating
HEX_DIGITS = 3  # of the key, for the bucket: 4096 buckets for each source


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def key_of(doc_id: Column, text_hash: Column, number: Column) -> Column:
    return F.md5(F.concat_ws("|", F.coalesce(doc_id.cast("string"), F.lit("")), F.coalesce(text_hash, F.lit("")), number.cast("string")))


def targets(sizes: DataFrame, share: float, most: float, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """(source, source_size, target) from (source, source_size), a row for each source."""
    order = W.partitionBy().orderBy(F.col("source").isNull(), "source")
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.row_number().over(order) - 1) % len(weights) + 1)
    every = W.partitionBy()
    weighed = sizes.select("source", "source_size", weight.cast("double").alias("w")).withColumn("limit", F.lit(float(most)) * F.col("source_size"))
    by_ratio = W.partitionBy().orderBy(F.col("limit") / F.col("w"), F.col("source").isNull(), "source")
    before = by_ratio.rowsBetween(W.unboundedPreceding, -1)
    level = (F.lit(float(share)) * F.sum("source_size").over(every) - F.coalesce(F.sum("limit").over(before), F.lit(0.0))) / (F.sum("w").over(every) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    leveled = weighed.withColumn("level", level)
    # The level at the first source that stays under its limit holds for it and all after it.
    final = F.min(F.when(F.col("level") * F.col("w") <= F.col("limit"), F.struct(F.col("limit") / F.col("w"), F.col("level")))).over(every)["level"]
    return leveled.withColumn("final", final).select("source", "source_size", F.coalesce(F.least(F.col("limit"), F.col("w") * F.col("final")), F.col("limit")).alias("target"))


def plan(rows: DataFrame, share: float = 1.5, most: float = 2.0, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """For each source its size, target, whole epochs, and the bucket and budget at which the last epoch is cut.

    rows: (source, bucket, size). The result has a row for each source.
    """
    buckets = rows.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    sizes = buckets.groupBy("source").agg(F.sum("bucket_size").alias("source_size"))
    aims = targets(sizes, share, most, weights).withColumn("budget", F.round("target").cast("long"))
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("budget") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    aims = aims.withColumn("epochs", epochs).withColumn("rest", F.col("budget") - F.col("epochs") * F.col("source_size"))
    upto = W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, W.currentRow)
    running = buckets.withColumn("bucket_end", F.sum("bucket_size").over(upto))
    named = aims.select(F.col("source").alias("aim_source"), "source_size", "target", "epochs", "rest")
    both = running.join(F.broadcast(named), F.col("source").eqNullSafe(F.col("aim_source")))
    cut = F.min(F.when(F.col("bucket_end") > F.col("rest"), F.struct("bucket", (F.col("rest") - F.col("bucket_end") + F.col("bucket_size")).alias("left"))))
    return both.groupBy("aim_source", "source_size", "target", "epochs").agg(cut.alias("cut")).select("aim_source", "source_size", "target", "epochs", F.col("cut.bucket").alias("cut_bucket"), F.col("cut.left").alias("cut_left"))


def _planned(rows: DataFrame, aims: DataFrame) -> DataFrame:
    """rows with epochs and `part`, the words of the last epoch that a row gives."""
    whole = rows.join(F.broadcast(aims), F.col("source").eqNullSafe(F.col("aim_source"))).drop("aim_source")
    at = F.col("bucket").eqNullSafe(F.col("cut_bucket"))
    others = whole.where(~at).withColumn("part", F.when(F.col("bucket") < F.col("cut_bucket"), F.col("size")).otherwise(F.lit(0)).cast("long"))
    order = W.partitionBy("source").orderBy("key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    left = F.col("cut_left") - F.coalesce(F.sum("size").over(order), F.lit(0))
    cut = whole.where(at).withColumn("part", F.greatest(F.lit(0), F.least(F.col("size"), left)).cast("long"))
    return others.unionByName(cut)


def _keyed(docs: DataFrame) -> DataFrame:
    """A stored row for each row of docs: doc_id, source, size, text_hash, and the number among equal ones."""
    return numbered_equals(durable(_rows(docs)), ["doc_id", "source", "text_hash"], "number")


def _rows(docs: DataFrame, *more: str) -> DataFrame:
    return docs.select("doc_id", "source", *more, word_count(F.col("text")).alias("size"), F.md5("text").alias("text_hash"))


def _bucketed(rows: DataFrame) -> DataFrame:
    keyed = rows.withColumn("key", key_of(F.col("doc_id"), F.col("text_hash"), F.col("number")))
    return keyed.withColumn("bucket", F.substring("key", 1, HEX_DIGITS)).drop("text_hash", "number")


def mix(docs: DataFrame, share: float = 1.5, most: float = 2.0, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """doc_id, size, source_size, target and taken (words, repeats counted) for each row of docs."""
    rows = durable(_bucketed(_keyed(docs)))
    aims = durable(plan(rows, share, most, weights))
    taken = (F.col("epochs") * F.col("size") + F.col("part")).alias("taken")
    return _planned(rows, aims).select("doc_id", "size", "source_size", "target", taken)


def take(docs: DataFrame, share: float = 1.5, most: float = 2.0, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """The mixed rows, all columns of docs unchanged: whole documents, once for each epoch that takes them.

    The document at a source's cut is taken whole, so a source may exceed its target by less than a document.
    Texts do not move, but for those of the buckets at the cuts; so equal rows are not numbered here and share
    a bucket, and near-duplicates are best removed before.
    """
    aims = durable(plan(_bucketed(_rows(docs).withColumn("number", F.lit(0))).select("source", "bucket", "size"), share, most, weights))
    names = docs.columns
    held = docs.select("doc_id", "source", "text", F.struct(*names).alias("held_row"))
    planned = _planned(_bucketed(_rows(held, "held_row").withColumn("number", F.lit(0))), aims)
    times = F.col("epochs") + (F.col("part") > 0).cast("long")
    return planned.select("held_row", F.explode(F.array_repeat(F.lit(0), times.cast("int"))).alias("copy")).select(*(F.col("held_row")[c].alias(c) for c in names))
