"""Measures over mapping sets, operators and answers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.answers import Answer
from ..plans.algebra import Query
from ..plans.choose import entropy
from ..plans.rewrite import operator_label, partition, represent
from ..sources.model import Mapping, TargetSchema


def overlap(a: Mapping, b: Mapping) -> float:
    """Correspondences in common over all different ones."""
    x, y = set(a.pairs()), set(b.pairs())
    return len(x & y) / len(x | y)


def mean_overlap(pairs: DataFrame) -> DataFrame:
    """Mean overlap over all unordered pairs of mappings, from the long form.

    The self-join is on the correspondence, so it is as large as what the mappings share.
    """
    one = pairs.select("mapping_id", F.concat_ws(">", "source", "target").alias("c"))
    sizes = one.groupBy("mapping_id").agg(F.count("*").alias("n"))
    common = one.alias("a").join(one.alias("b"), (F.col("a.c") == F.col("b.c")) & (F.col("a.mapping_id") < F.col("b.mapping_id"))).groupBy(F.col("a.mapping_id").alias("i"), F.col("b.mapping_id").alias("j")).agg(F.count("*").alias("both"))
    left, right = sizes.select(F.col("mapping_id").alias("i"), F.col("n").alias("ni")), sizes.select(F.col("mapping_id").alias("j"), F.col("n").alias("nj"))
    ratio = common.join(left, "i").join(right, "j").select((F.col("both") / (F.col("ni") + F.col("nj") - F.col("both"))).alias("r"))
    h = sizes.count()
    return ratio.agg((F.sum("r") / F.lit(h * (h - 1) / 2)).alias("mean_overlap"))


def operator_groups(query: Query, schema: TargetSchema, mappings: list[Mapping]) -> list[tuple[int, str, int, float]]:
    """(number, kind, groups, entropy over mappings) of each operator of a query."""
    out = []
    for k, op in enumerate(query.operators()):
        groups = represent(partition(mappings, lambda m, op=op: operator_label(query, schema, op, m)))
        out.append((k, type(op).__name__.lower(), len(groups), entropy([len(g.members) for g in groups])))
    return out


def improvement(slow: float, fast: float) -> float:
    return (slow - fast) / slow


def loss(best: Answer, whole: Answer) -> DataFrame:
    """What the single best mapping misses: tuples and mass that it does not have."""
    names = whole.columns()
    missed = whole.df.join(best.df.select(*names), [whole.df[c].eqNullSafe(best.df[c]) for c in names], "left_anti")
    totals = whole.df.agg(F.count("*").alias("n_tuples"), F.sum("probability").alias("all_mass"))
    return missed.agg(F.count("*").alias("n_missed"), F.coalesce(F.sum("probability"), F.lit(0)).alias("mass")).crossJoin(totals).select("n_tuples", "n_missed", F.round(F.col("mass").cast("double"), 9).alias("missed_mass"))


def mass(mask: str, masses: dict[int, str]) -> Column:
    """Mass of the bits of a mask column, as an expression for SQL or DataFrames."""
    terms = [F.when(F.getbit(mask, F.lit(k)) == 1, F.lit(p).cast("decimal(20,10)")).otherwise(F.lit("0").cast("decimal(20,10)")) for k, p in masses.items()]
    return F.aggregate(F.array(*terms), F.lit("0").cast("decimal(20,10)"), lambda a, x: (a + x).cast("decimal(20,10)"))
