"""Line dedup with compressed keep bitmaps; DataFrame functions only.

The lines of all texts become (128-bit hash of the key, document, text version, position) rows, range-
partitioned by hash and document and sorted by hash, document, version and position. As the range has the
document in it, a line that a third of all documents share is spread over partitions. A window over this order
streams the first occurrence of a key in each document, with the number of lines that it stands for; the first
occurrences are counted by key, in each partition before they are shuffled. Keys in enough documents come
back to the lines, and each document that loses any gets a bitmap of the lines that it keeps: words of 64
lines, of which only those are stored that have a dropped line, in order.

Keys: stripped of ASCII white space and with A-Z in lower case. Keys of `least_chars` code points or more,
in `least_docs` documents or more, lose all lines but those of the largest doc_id that has them.

Defined cases: a null or empty text is one empty line; repeated rows of a doc_id are one document, and
different texts under one doc_id are each cut by themselves; documents of null doc_id neither count nor lose
lines; other columns are ignored; an empty table gives an empty result. A text of any number of lines takes
time and memory linear in it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import ASCII_SPACE, BROADCAST_BYTES, ascii_lower, durable, small_side, spread_join

HASH = ["h1", "h2"]
WORD = 64  # lines of a word of the bitmap


def lines_of(docs: DataFrame, least_chars: int) -> DataFrame:
    """(h1, h2, doc_id, version, pos) of the lines whose keys are long enough; version is the hash of the text."""
    # The version is made before the text is cut: beside it, it would be made again for each line.
    whole = docs.where(F.col("doc_id").isNotNull() & (F.char_length("text") >= least_chars)).select("doc_id", F.xxhash64("text").alias("version"), F.split("text", "\n").alias("lines"))
    exploded = whole.select("doc_id", "version", F.posexplode("lines").alias("pos", "line"))
    stripped = exploded.withColumn("line", F.btrim("line", F.lit(ASCII_SPACE))).where(F.char_length("line") >= least_chars)
    key = ascii_lower(F.col("line"))
    return stripped.select(F.xxhash64(key).alias("h1"), F.xxhash64(F.lit("second"), key).alias("h2"), "doc_id", "version", "pos")


def first_occurrences(docs: DataFrame, least_chars: int) -> DataFrame:
    """(h1, h2, doc_id, version, pos) of the first line of each key in each document, streamed from the sorted ranges."""
    ordered = lines_of(docs, least_chars).repartitionByRange(*HASH, "doc_id")
    order = W.partitionBy(*HASH, "doc_id").orderBy("version", "pos")  # the range is already by these: a sort, and no shuffle
    return ordered.withColumn("turn", F.row_number().over(order)).where(F.col("turn") == 1).drop("turn")


def frequent_keys(docs: DataFrame, least_chars: int, least_docs: int) -> DataFrame:
    """(h1, h2, last): the keys in enough documents, with the largest doc_id of each."""
    counted = first_occurrences(docs, least_chars).groupBy(*HASH).agg(F.count("*").alias("docs"), F.max("doc_id").alias("last"))
    return counted.where(F.col("docs") >= least_docs).select(*HASH, "last")


def keep_bitmaps(docs: DataFrame, least_chars: int = 40, least_docs: int = 5, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(doc_id, version, bitmap, n_dropped) of the texts that lose a line.

    bitmap: array of (word, keep); bit b of keep tells whether line 64 * word + b stays, and words that are not
    there keep all of their lines.
    """
    keys = durable(frequent_keys(docs, least_chars, least_docs))
    side, lines = small_side(keys, most_bytes), lines_of(docs, least_chars)
    found = lines.join(side, HASH) if side is not keys else spread_join(lines, keys, HASH, by=["doc_id"])
    lost = found.where(F.col("doc_id") != F.col("last"))
    words = lost.groupBy("doc_id", "version", F.shiftright("pos", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, pos & 63)")).alias("drop"))
    entry = F.struct("word", F.bitwise_not("drop").alias("keep"))
    return words.groupBy("doc_id", "version").agg(F.array_sort(F.collect_list(entry)).alias("bitmap"), F.sum(F.bit_count("drop")).alias("n_dropped"))


def unpacked(bitmap: str, n_words: str) -> str:
    """SQL of one flag for each line of n_words words."""
    gap = f"r.word - if(i = 0, 0, {bitmap}[i - 1].word + 1)"
    listed = f"flatten(transform({bitmap}, (r, i) -> concat(array_repeat(-1L, {gap}), array(r.keep))))"
    dense = f"concat({listed}, array_repeat(-1L, {n_words} - 1 - {bitmap}[size({bitmap}) - 1].word))"
    return f"flatten(transform({dense}, m -> transform(sequence(0, {WORD - 1}), b -> getbit(m, b) = 1)))"


def dedup_lines(docs: DataFrame, least_chars: int = 40, least_docs: int = 5, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """doc_id, n_lines, n_dropped, bitmap (null if nothing is dropped) and the kept text for each row of docs."""
    made = durable(keep_bitmaps(docs, least_chars, least_docs, most_bytes))
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("whole"), F.xxhash64("text").alias("version"))
    both = rows.join(small_side(made, most_bytes), ["doc_id", "version"], "left").withColumn("lines", F.split("whole", "\n"))
    # The flags are an argument beside the lines, so they are unpacked once for a text; nulls are left out when lines are joined.
    left = F.expr(f"zip_with(lines, {unpacked('bitmap', 'shiftright(size(lines) - 1, 6) + 1')}, (line, flag) -> if(flag, line, null))")
    kept = F.when(F.col("bitmap").isNull(), F.col("whole")).otherwise(F.array_join(left, "\n"))
    return both.select("doc_id", F.size("lines").cast("long").alias("n_lines"), F.coalesce("n_dropped", F.lit(0)).cast("long").alias("n_dropped"), "bitmap", kept.alias("kept"))
