"""Probabilistic answers: distinct tuples with the mass of the mappings that give them."""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from decimal import Decimal
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .compile import MASS


@dataclass
class Stats:
    """What an evaluation did: counters that do not depend on how Spark fuses operators."""

    reps: int = 0
    source_queries: int = 0
    source_ops: int = 0
    states: int = 0
    pruned: int = 0
    leaves: int = 0
    peak_states: int = 0
    scans: int = 0  # of relations, by the jobs that ran before the answer; see Answer.scans()
    stored: int = 0  # results that were stored for use again
    plan_ms: float = 0.0
    log: list[tuple] = field(default_factory=list)


def scans_in(df: DataFrame) -> int:
    """How many times the plan of a frame reads a relation."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    return sum(leaves.apply(k).nodeName().startswith(("LogicalRelation", "Relation", "HiveTableRelation", "LocalRelation")) for k in range(leaves.size()))


def shuffles_in(df: DataFrame) -> int:
    """How many exchanges the plan of a frame has, before it adapts."""
    return len(re.findall(r"\bExchange \w+partitioning", df._jdf.queryExecution().executedPlan().toString()))


@dataclass
class Answer:
    df: DataFrame  # answer columns and `probability` (decimal until rounded)
    stats: Stats
    branches: list[tuple[DataFrame, Decimal]] = field(default_factory=list)  # (tuples of a rep, its mass)
    empty_mass: Decimal = Decimal(0)  # of reps known to be empty before any job
    members: list[tuple[int, ...]] = field(default_factory=list)  # of the mappings behind each branch
    shared: object = None  # what holds cached results
    some: list[DataFrame] = field(default_factory=list)  # of mask execution: the mass of the reps with a tuple, in a row each

    def columns(self) -> list[str]:
        return [c for c in self.df.columns if c != "probability"]

    def scans(self) -> int:
        """Reads of relations by all jobs, the answer's own included."""
        return self.stats.scans + scans_in(self.df)

    def release(self) -> None:
        """Give back what was cached; stored results stay in the checkpoint folder."""
        if self.shared is not None:
            self.shared.release()

    def lineage(self) -> DataFrame:
        """Each tuple with the sorted ids of the mappings that give it."""
        if not self.members:
            raise ValueError("this method does not keep which mappings give a tuple")
        rows = [df.withColumn("mapping_ids", F.lit(list(ids)).cast("array<int>")) for (df, _), ids in zip(self.branches, self.members, strict=True)]
        union = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), rows)
        names = [c for c in union.columns if c != "mapping_ids"]
        return union.groupBy(*names).agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("mapping_ids")))).alias("mapping_ids"))

    def reweight(self, masses: dict[int, Decimal]) -> Answer:
        """The answer under other probabilities of the same mappings; no source query changes."""
        if not self.members:
            raise ValueError("this method does not keep which mappings give a tuple")
        branches = [(df, sum((masses.get(i, Decimal(0)) for i in ids), Decimal(0))) for (df, _), ids in zip(self.branches, self.members, strict=True)]
        return Answer(combine(branches), self.stats, branches, 1 - sum((m for _, m in branches), Decimal(0)), self.members, self.shared)

    def rounded(self, digits: int = 9) -> DataFrame:
        return self.df.withColumn("probability", F.round(F.col("probability").cast("double"), digits))

    def ranked(self, k: int | None = None) -> DataFrame:
        """By probability, then by value: a total order."""
        order = [F.desc("probability"), *(F.asc_nulls_first(c) for c in self.columns())]
        return self.df.orderBy(*order) if k is None else self.df.orderBy(*order).limit(k)

    def numbered(self) -> DataFrame:
        """With dense rank by probability and the running share of rows; one task sorts the answer's tuples by rank group."""
        totals = self.df.groupBy("probability").agg(F.count("*").alias("n"))
        order = W.orderBy(F.desc("probability"))
        ranks = totals.select(F.col("probability"), F.dense_rank().over(order).alias("dense_rank"), (F.sum("n").over(order) - F.col("n") + 1).alias("rank"))
        return self.df.join(F.broadcast(ranks), "probability")

    def at_least(self, p: float) -> DataFrame:
        return self.df.where(F.col("probability") >= F.lit(str(p)).cast(MASS))

    def certain(self) -> DataFrame:
        return self.df.where(F.col("probability") == 1)

    def expected(self, column: str = "value") -> DataFrame:
        """Mean and variance of an aggregate's value, over the worlds in which it is not null."""
        v, p = F.col(column).cast("double"), F.col("probability").cast("double")
        mass, first, second = F.sum(F.when(v.isNotNull(), p)), F.sum(v * p), F.sum(v * v * p)
        return self.df.agg((first / mass).alias("expected"), (second / mass - (first / mass) * (first / mass)).alias("variance"), mass.alias("mass"))

    def null_mass(self) -> DataFrame:
        """The mass of the reps whose source query returns nothing."""
        spark = self.df.sparkSession
        if self.some:
            rows = reduce(DataFrame.union, self.some)
            return rows.agg((F.lit(1).cast(MASS) - F.coalesce(F.sum("m"), F.lit(0).cast(MASS))).cast("double").alias("null_mass"))
        found = [df.limit(1).select(F.lit(str(m)).cast(MASS).alias("m")) for df, m in self.branches]
        rows = reduce(DataFrame.union, found) if found else spark.range(0).select(F.lit("0").cast(MASS).alias("m"))
        return rows.agg((F.lit(1).cast(MASS) - F.coalesce(F.sum("m"), F.lit(0).cast(MASS))).cast("double").alias("null_mass"))

    def write(self, path: str, form: str = "parquet", partition_by: str | None = None) -> None:
        writer = self.df.write.mode("overwrite").format(form)
        (writer.partitionBy(partition_by) if partition_by else writer).save(path)

    def compare(self, other: Answer) -> DataFrame:
        """Tuples on which two answers differ, null-safe."""
        a, b = self.df.withColumnRenamed("probability", "p1").alias("a"), other.df.withColumnRenamed("probability", "p2").alias("b")
        on = reduce(Column.__and__, (F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in self.columns()))
        return a.join(b, on, "full_outer").where(~F.col("p1").eqNullSafe(F.col("p2")))


def nothing(spark, query, schema) -> DataFrame:
    """The answer without a tuple, when no mapping has partners for all attributes."""
    columns = ", ".join(f"`{a.split('.')[1]}` {schema.type_of(a)}" for _, a in query.projection or ()) or "value bigint"
    return spark.createDataFrame([], f"{columns}, probability {MASS}")


def combine(branches: list[tuple[DataFrame, Decimal]], duplicates: str = "merge") -> DataFrame:
    """Union of the branches with their masses; equal tuples add up in one shuffle, unless they are kept apart."""
    rows = [df.withColumn("mass", F.lit(str(m)).cast(MASS)) for df, m in branches]
    union = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), rows)
    if duplicates == "keep":
        return union.withColumnRenamed("mass", "probability")
    names = [c for c in union.columns if c != "mass"]
    return union.groupBy(*names).agg(F.sum("mass").cast(MASS).alias("probability"))
