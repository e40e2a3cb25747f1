"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: The ASCII white space of the contracts, [\x20\x09-\x0D], as Spark's trim() takes it.
ASCII_SPACE = " \t\n\x0b\x0c\r"
#: A word of the contracts, for Java's and DuckDB's regular expressions.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage with an eager checkpoint in the folder that the cluster names.

    The folder comes from spark.checkpoint.dir. Where that is unset, a local master (tests) gets a folder of
    its own; a cluster is refused, as a machine-local folder would be lost with its machine.
    """
    spark = df.sparkSession
    if not spark.conf.get("spark.checkpoint.dir", None) and not spark.sparkContext.getCheckpointDir():
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="polymap-checkpoint-"))
    return df.checkpoint(eager=True)


def held_out(doc_id: Column) -> Column:
    """Whether a document is in the test fold: crc32 of the id as text leaves remainder 2 modulo 4."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only. lower() is used where the text has no other letters, as it is much faster."""
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, upper, lower))


PIECE_BYTES = 2 << 20


def map_arrow(df: DataFrame, columns: list[str], work: Callable[[pa.RecordBatch], list], schema: str, text: str | tuple[str, ...] = "text") -> DataFrame:
    """Apply work() to record batches of about PIECE_BYTES of text at most (a longer text is alone).

    work() returns the columns of the schema as arrays; a row for each row, or any other number.
    """
    out = to_arrow_schema(StructType.fromDDL(schema))
    names = (text,) if isinstance(text, str) else text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for piece in pieces(batch, *map(batch.schema.get_field_index, names)):
                yield pa.RecordBatch.from_arrays([pa.array(c, type=f.type) if not isinstance(c, pa.Array) else c.cast(f.type) for c, f in zip(work(piece), out, strict=True)], schema=out)

    return df.select(*columns).mapInArrow(run, schema)


def pieces(batch: pa.RecordBatch, *columns: int) -> Iterator[pa.RecordBatch]:
    sizes = sum(pc.fill_null(pc.binary_length(batch.column(c)), 0).to_numpy(zero_copy_only=False) for c in columns)
    start, total = 0, 0
    for k, size in enumerate(sizes.tolist()):
        if k > start and total + size > PIECE_BYTES:
            yield batch.slice(start, k - start)
            start, total = k, 0
        total += size
    if start < batch.num_rows:
        yield batch.slice(start)


def numbered_words(texts: pa.Array, lower: bool = False) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """The words of texts, split at ASCII white space: (number of each word, first word of each text, different words).

    There is one more entry in the second than texts. lower: Unicode lower case.
    """
    texts = pc.fill_null(texts, "")
    lists = pc.ascii_split_whitespace(pc.utf8_lower(texts) if lower else texts)
    words, offsets = lists.flatten(), np.asarray(lists.offsets, dtype=np.int64)
    offsets = offsets - offsets[0]
    encoded = words.dictionary_encode()
    codes, unique = encoded.indices.to_numpy(zero_copy_only=False).astype(np.int64), encoded.dictionary.to_numpy(zero_copy_only=False).tolist()
    if "" in unique:  # what precedes leading or follows trailing white space
        empty = unique.index("")
        kept = codes != empty
        offsets = np.concatenate([[0], np.cumsum(kept)])[offsets]
        codes = codes[kept]
    return codes, offsets, unique


def sums_by_text(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sums of the values between consecutive offsets; empty texts have zero."""
    out = np.zeros((len(offsets) - 1, *values.shape[1:]), dtype=values.dtype)
    full = np.flatnonzero(offsets[1:] > offsets[:-1])
    if len(full):
        out[full] = np.add.reduceat(values, offsets[full], axis=0)
    return out


BROADCAST_BYTES = 16 << 20


def bytes_of(df: DataFrame) -> Column:
    """An aggregate of about how many bytes the rows of df take: eight a value, and what strings and arrays hold."""
    size = F.lit(0)
    for f in df.schema.fields:
        kind = f.dataType.typeName()
        size = size + 8
        if kind in ("string", "binary"):
            size = size + F.coalesce(F.octet_length(F.col(f"`{f.name}`")), F.lit(0))
        elif kind in ("array", "map"):
            size = size + 16 * F.greatest(F.size(F.col(f"`{f.name}`")), F.lit(0))
    return F.coalesce(F.sum(size.cast("long")), F.lit(0))


def small_side(df: DataFrame, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Mark a durable table for broadcast only if its rows are measured to take at most `most_bytes`; else joins shuffle."""
    return F.broadcast(df) if df.agg(bytes_of(df)).first()[0] <= most_bytes else df


SHARE_ROWS = 1000


def spread_join(rows: DataFrame, values: DataFrame, keys: list[str], how: str = "inner", by: list[str] | None = None, per: int = SHARE_ROWS, counted: DataFrame | None = None) -> DataFrame:
    """rows joined with `values`, which has a row for each key at most; keys of many rows are split.

    A key of more than `per` rows is cut in shares (by the hash of the columns `by`, all of them by default),
    and its value is copied to each. So no task gets more of a hot key than a share, and the copies are no
    more than the rows over `per`. `counted` may give the keys of the rows more cheaply. Null keys match nothing.
    """
    hot = (rows if counted is None else counted).groupBy(*keys).agg(F.count("*").alias("share_n")).where(F.col("share_n") > per)
    shares = small_side(durable(hot.select(*keys, F.ceil(F.col("share_n") / per).cast("int").alias("share_of"))))
    own = by or [c for c in rows.columns if c not in keys]
    left = rows.join(shares, keys, "left").withColumn("share", F.coalesce(F.pmod(F.xxhash64(*own), F.col("share_of")), F.lit(0)).cast("long")).drop("share_of")
    right = values.join(shares, keys, "left").withColumn("share", F.explode(F.sequence(F.lit(0).cast("long"), F.coalesce(F.col("share_of"), F.lit(1)).cast("long") - 1))).drop("share_of")
    return left.join(right, [*keys, "share"], how).drop("share")


def numbered_equals(rows: DataFrame, columns: list[str], name: str) -> DataFrame:
    """rows (a durable table) with the number of each among the rows that are equal in the columns, from 0.

    Equal rows are counted by the partition that holds them, and numbered inside it; so a group of any size is
    numbered in as many parts as it has partitions. Which of two rows that are equal in all columns gets which
    number is left open, and nothing can depend on it.
    """
    held = rows.withColumn("equal_hash", F.xxhash64(*columns)).withColumn("equal_part", F.spark_partition_id())
    counts = held.groupBy("equal_hash", "equal_part").agg(F.count("*").alias("equal_n"))
    group = W.partitionBy("equal_hash")
    starts = counts.withColumn("equal_start", F.sum("equal_n").over(group.orderBy("equal_part").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("equal_n")).withColumn("equal_all", F.sum("equal_n").over(group))
    repeated = small_side(durable(starts.where(F.col("equal_all") > 1).select("equal_hash", "equal_part", "equal_start")))
    both = held.join(repeated, ["equal_hash", "equal_part"], "left")
    number = F.row_number().over(W.partitionBy("equal_hash", "equal_part").orderBy(*columns)) - 1 + F.col("equal_start")
    alone = both.where(F.col("equal_start").isNull()).withColumn(name, F.lit(0).cast("long"))
    others = both.where(F.col("equal_start").isNotNull()).withColumn(name, number.cast("long"))
    return alone.unionByName(others).drop("equal_hash", "equal_part", "equal_start")
