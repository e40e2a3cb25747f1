"""Joins that Spark has no good plan for: as-of, range, interval overlap, and skewed equality.

All are compositions of equi-joins, windows and aggregates, so no side is ever broadcast unchecked and no
nested loop is planned.

Defined cases: rows with a null key, time or bound match nothing (left rows of an as-of join stay, with
nulls); repeated rows give repeated matches; an interval whose start is above its end is empty.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

LEVELS = range(-20, 64)  # powers of two of the bins' widths


def as_of(left: DataFrame, right: DataFrame, keys: list[str], left_time: str, right_time: str, values: list[str], bucket: str = "1 day") -> DataFrame:
    """left with the values of the latest right row of the same keys at or before its time.

    Ties in time go to the greatest values. Time is cut into buckets, and a task sorts one bucket of a key; what
    comes over from earlier buckets is one row for each bucket, so a hot key is spread over its buckets.
    """
    width = F.expr(f"INTERVAL {bucket}")
    held = F.struct(F.col(right_time).alias("asof_time"), *values)
    r = right.where(F.col(right_time).isNotNull()).select(*keys, F.col(right_time).alias("asof_at"), F.lit(0).alias("asof_side"), held.alias("asof_right"))
    r = reduce(lambda d, k: d.where(F.col(k).isNotNull()), keys, r)
    names = left.columns
    lf = left.select(*keys, F.col(left_time).alias("asof_at"), F.lit(1).alias("asof_side"), F.struct(*names).alias("asof_left"))
    both = r.unionByName(lf, allowMissingColumns=True).withColumn("asof_bucket", _bucket(F.col("asof_at"), width))
    last = both.groupBy(*keys, "asof_bucket").agg(F.max("asof_right").alias("asof_last"))
    carried = last.withColumn("asof_before", F.last("asof_last", ignorenulls=True).over(W.partitionBy(*keys).orderBy("asof_bucket").rowsBetween(W.unboundedPreceding, -1))).drop("asof_last")
    order = W.partitionBy(*keys, "asof_bucket").orderBy("asof_at", "asof_side", "asof_right").rowsBetween(W.unboundedPreceding, W.currentRow)
    within = both.withColumn("asof_seen", F.last("asof_right", ignorenulls=True).over(order)).where("asof_side = 1")
    on = reduce(Column.__and__, (F.col(f"w.{k}").eqNullSafe(F.col(f"c.{k}")) for k in [*keys, "asof_bucket"]))
    joined = within.alias("w").join(carried.alias("c"), on, "left")
    found = F.when(F.col("w.asof_at").isNotNull(), F.coalesce("asof_seen", "asof_before"))
    return joined.select("asof_left", found.alias("asof_found")).select(*(F.col("asof_left")[c].alias(c) for c in names), *(F.col("asof_found")[v].alias(v) for v in values))


def _bucket(time: Column, width: Column) -> Column:
    """Number of a time's bucket."""
    epoch = F.lit("1970-01-01 00:00:00").cast("timestamp")
    micros = F.unix_micros(epoch + width) - F.unix_micros(epoch)
    return F.floor(F.unix_micros(time.cast("timestamp")) / micros).cast("long")


def range_join(points: DataFrame, intervals: DataFrame, point: str, low: str, high: str, open_low: bool = False) -> DataFrame:
    """Pairs of points and intervals with low <= point <= high (low < point on request); all columns of both.

    An interval goes to the bins that it touches at the level above its own length, two at most; a point goes to its bin at
    each level in use, of which there are few (they are powers of two). So long and short intervals cost alike.
    """
    size = F.col(high).cast("double") - F.col(low).cast("double")
    level = F.greatest(F.lit(LEVELS.start), F.least(F.lit(LEVELS.stop - 1), F.ceil(F.log2(F.when(size > 0, size).otherwise(F.lit(2.0**LEVELS.start)))) + 1)).cast("int")
    whole = intervals.where(size >= 0).withColumn("range_level", level)
    used = sorted(r[0] for r in whole.select("range_level").distinct().collect())  # at most one row for each level
    place = lambda c, lv: F.floor(c.cast("double") / F.pow(F.lit(2.0), lv)).cast("decimal(38,0)")
    ends = F.array_distinct(F.array(place(F.col(low), F.col("range_level")), place(F.col(high), F.col("range_level"))))
    spread = whole.withColumn("range_bin", F.explode(ends))
    at = F.array(*(F.struct(F.lit(lv).alias("range_level"), place(F.col(point), F.lit(lv)).alias("range_bin")) for lv in used)) if used else F.array(F.struct(F.lit(0).alias("range_level"), F.lit(0).cast("decimal(38,0)").alias("range_bin")))
    placed = points.where(F.col(point).isNotNull()).withColumn("range_at", F.explode(at)).select(*points.columns, F.col("range_at.range_level").alias("range_level"), F.col("range_at.range_bin").alias("range_bin"))
    joined = placed.join(spread, ["range_level", "range_bin"])
    inside = (F.col(point) > F.col(low) if open_low else F.col(point) >= F.col(low)) & (F.col(point) <= F.col(high))
    return joined.where(inside).drop("range_level", "range_bin")


def overlap_join(a: DataFrame, b: DataFrame, a_low: str, a_high: str, b_low: str, b_high: str) -> DataFrame:
    """Pairs of closed intervals that have a point in common: one starts inside the other. Column names are distinct."""
    a, b = (d.where(F.col(x) <= F.col(y)) for d, x, y in ((a, a_low, a_high), (b, b_low, b_high)))
    first = range_join(b, a, b_low, a_low, a_high)
    second = range_join(a, b, a_low, b_low, b_high, open_low=True)
    return first.unionByName(second)


def salted_join(large: DataFrame, small: DataFrame, keys: list[str], share: float = 0.01, salts: int = 64, how: str = "inner") -> DataFrame:
    """Equality join in which a key with more than `share` of the large side's rows is dealt over `salts` tasks.

    Hot keys are 1 / share at most, so they are broadcast; rows of other keys are not copied. how: inner, left,
    left_semi or left_anti, with the large side on the left.
    """
    # The salt is a hash of the row, so that a task that runs again gives the same rows the same place.
    counts = large.groupBy(*keys).agg(F.count("*").alias("salt_n"))
    total = large.count()
    hot = F.broadcast(counts.where(F.col("salt_n") > F.lit(share * total)).select(*keys, F.lit(True).alias("salt_hot")))
    salted = large.join(hot, keys, "left").withColumn("salt", F.when(F.col("salt_hot"), F.pmod(F.xxhash64(*large.columns), F.lit(salts))).otherwise(F.lit(0)).cast("int")).drop("salt_hot")
    every = F.when(F.col("salt_hot"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    copied = small.join(hot, keys, "left").withColumn("salt", F.explode(every)).drop("salt_hot")
    return salted.join(copied, [*keys, "salt"], how).drop("salt")
