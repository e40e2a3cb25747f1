"""Sharding by fixed virtual slots; DataFrame functions only.

Records hash into a fixed number of slots, thousands of them. Bytes are added up for each slot, and a
versioned map says in which shard each slot is. A new map deals the slots, largest first, each to the shard
that is least full so far; rebalancing edits a map and moves as few bytes as it needs. The map has one row
for each slot whatever the size of the data, so it can always be broadcast.

A slot takes the hash of the id and the text together, so that neither a hot id nor a large group of equal
texts fills a slot by itself; rows that are equal in all of this are numbered (in parts, where they lie), and
the number goes into the hash, so that a row repeated many times is spread over the slots as well.

Defined cases: a null text has no bytes, a null id counts as a value of its own, repeated rows are records of
their own, an empty table gives an empty result, other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import durable, numbered_equals

OVERHEAD = 8  # bytes that each record takes besides its text


def record_size(text: Column) -> Column:
    return (F.coalesce(F.octet_length(text), F.lit(0)) + OVERHEAD).cast("long")


def records(docs: DataFrame, slots: int, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """A stored row for each row of docs: the kept columns, size, text_crc32 and virtual_slot."""
    rows = docs.select(*keep, record_size(F.col("text")).alias("size"), F.crc32("text").cast("long").alias("text_crc32"), F.xxhash64("text").alias("text_hash"))
    named = [*keep, "size", "text_crc32", "text_hash"]
    numbered = numbered_equals(durable(rows), named, "equal_number")
    return durable(numbered.select(*named[:-1], F.pmod(F.xxhash64(*keep, "text_hash", "equal_number"), F.lit(slots)).cast("int").alias("virtual_slot")))


def slot_sizes(rows: DataFrame, slots: int) -> DataFrame:
    """(v, bytes, records) for every slot v, empty ones included, from records()."""
    found = rows.groupBy(F.col("virtual_slot").alias("v")).agg(F.sum("size").alias("bytes"), F.count("*").alias("records"))
    every = rows.sparkSession.range(0, slots, 1, 1).select(F.col("id").cast("int").alias("v"))
    return every.join(F.broadcast(found), "v", "left").select("v", F.coalesce("bytes", F.lit(0)).alias("bytes"), F.coalesce("records", F.lit(0)).alias("records"))


def deal(sizes: DataFrame, shards: int, version: int = 1) -> DataFrame:
    """A new map (version, v, shard, bytes, records): largest slot first, to the least full shard.

    The fold runs over one array of as many entries as there are slots.
    """
    order = F.array_sort(F.collect_list(F.struct((-F.col("bytes")).alias("minus"), F.col("v"), F.col("records"))))
    folded = F.expr(f"""
        aggregate(o,
            named_struct('full', transform(sequence(0, {shards - 1}), k -> named_struct('load', 0L, 'shard', k)), 'out', cast(array() as array<struct<v:int,shard:int,bytes:bigint,records:bigint>>)),
            (s, x) -> named_struct(
                'full', concat(slice(array_sort(s.full), 2, {shards - 1}), array(named_struct('load', array_min(s.full).load - x.minus, 'shard', array_min(s.full).shard))),
                'out', concat(s.out, array(named_struct('v', x.v, 'shard', array_min(s.full).shard, 'bytes', -x.minus, 'records', x.records)))),
            s -> s.out)""") if shards > 1 else F.expr("transform(o, x -> named_struct('v', x.v, 'shard', 0, 'bytes', -x.minus, 'records', x.records))")
    return sizes.agg(order.alias("o")).select(F.inline(folded)).select(F.lit(version).alias("version"), "v", "shard", "bytes", "records")


def grow(slot_map: DataFrame, shards: int) -> DataFrame:
    """The next version with one more shard, numbered `shards`: each shard gives up what it has above the new mean.

    Slots move into the new shard only. From each shard go the smallest slots, as long as it stays at or
    above the mean.
    """
    mean = F.sum("bytes").over(W.partitionBy()) / F.lit(shards + 1)
    own = W.partitionBy("shard")
    left = F.sum("bytes").over(own) - F.sum("bytes").over(own.orderBy("bytes", "v").rowsBetween(W.unboundedPreceding, W.currentRow))
    moved = slot_map.withColumn("moves", left >= mean)
    return moved.select((F.col("version") + 1).alias("version"), "v", F.when(F.col("moves"), F.lit(shards)).otherwise(F.col("shard")).cast("int").alias("shard"), "bytes", "records")


def rebalance(slot_map: DataFrame, sizes: DataFrame, shards: int) -> DataFrame:
    """The next version for new sizes: slots leave the shards that are over the mean, the smallest first, and are dealt out.

    A shard keeps its largest slots up to the mean; the slots that leave fill the room of the other shards
    in the order of their running bytes.
    """
    now = slot_map.select("version", "v", "shard").join(F.broadcast(sizes), "v")
    mean = F.sum("bytes").over(W.partitionBy()) / F.lit(shards)
    kept = F.sum("bytes").over(W.partitionBy("shard").orderBy(F.desc("bytes"), "v").rowsBetween(W.unboundedPreceding, W.currentRow))
    marked = now.withColumn("stays", (kept <= mean) | (kept == F.col("bytes"))).withColumn("mean", mean)
    room = marked.groupBy("shard").agg(F.greatest(F.lit(0.0), F.first("mean") - F.sum(F.when(F.col("stays"), F.col("bytes")).otherwise(0))).alias("room"))
    every = slot_map.sparkSession.range(0, shards, 1, 1).select(F.col("id").cast("int").alias("shard"))
    whole = marked.agg(F.max("mean").alias("mean"))
    room = every.join(F.broadcast(room), "shard", "left").join(F.broadcast(whole), F.lit(True), "left").select("shard", F.coalesce("room", "mean").alias("room"))
    upto = W.partitionBy().orderBy("shard").rowsBetween(W.unboundedPreceding, W.currentRow)
    rooms = room.withColumn("room_end", F.sum("room").over(upto)).withColumn("room_start", F.col("room_end") - F.col("room")).select(F.col("shard").alias("to"), "room_start", "room_end")
    middle = F.sum("bytes").over(W.partitionBy().orderBy(F.desc("bytes"), "v").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("bytes") / 2
    leaving = marked.where(~F.col("stays")).withColumn("at", middle)
    dealt = leaving.join(F.broadcast(rooms), (F.col("at") >= F.col("room_start")) & (F.col("at") < F.col("room_end")), "left")
    moved = dealt.select("version", "v", F.coalesce("to", "shard").alias("shard"), "bytes", "records")
    return marked.where("stays").select("version", "v", "shard", "bytes", "records").unionByName(moved).withColumn("version", F.col("version") + 1)


def save_map(slot_map: DataFrame, folder: str) -> None:
    """Add a version to a map table; earlier versions stay readable."""
    slot_map.coalesce(1).write.mode("append").partitionBy("version").parquet(folder)


def load_map(spark, folder: str, version: int | None = None) -> DataFrame:
    """A version of a stored map, the latest by default."""
    stored = spark.read.parquet(folder)
    chosen = stored.agg(F.max("version")).first()[0] if version is None else version
    return stored.where(F.col("version") == chosen).select("version", "v", "shard", "bytes", "records")


def place(rows: DataFrame, slot_map: DataFrame) -> DataFrame:
    """records() with shard, and slot: the place in the shard, gapless from 0.

    Places come in two levels: the row number in the virtual slot, and the records of the slots before it in
    the same shard, from the map. So no task sees more than one virtual slot.
    """
    before = W.partitionBy("shard").orderBy("v").rowsBetween(W.unboundedPreceding, -1)
    located = slot_map.select("v", "shard", F.coalesce(F.sum("records").over(before), F.lit(0)).alias("start"))
    order = W.partitionBy("virtual_slot").orderBy(*(c for c in rows.columns if c != "virtual_slot"))
    return rows.withColumn("place", F.row_number().over(order)).join(F.broadcast(located), F.col("virtual_slot") == F.col("v")).withColumn("slot", (F.col("start") + F.col("place") - 1).cast("long")).drop("v", "start", "place")


def shard_by_bytes(docs: DataFrame, shards: int = 24, slots: int = 4096, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """records() of docs with their shards and places, by a new map."""
    rows = records(docs, slots, keep)
    return place(rows, durable(deal(slot_sizes(rows, slots), shards)))
