"""GROUP BY, ROLLUP and CUBE over target attributes, under uncertain mappings.

Every group of a mapping is a tuple of the answer (its keys, which keys are rolled up, its value), and equal
tuples of different mappings add up. Products are factored: each component is aggregated by its own keys
before components meet, so what is multiplied is groups, not rows.

Defined cases: a mapping in which an attribute has no partner gives no tuple; no rows give no groups, but a
grand total of 0 or null (rollup, cube); nulls are a group; a null measure is left out of the value, as in SQL.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.algebra import Query
from ..plans.rewrite import SourceQuery, owner, reps_of, rewrite
from ..sources.catalog import Catalog
from ..sources.model import Mapping, TargetSchema
from .answers import Answer, Stats, combine
from .compile import WIDE, column_of, components, fragment_frames, join_all, links_of

KINDS = ("count", "sum", "min", "max")


def _one(sq: SourceQuery, catalog: Catalog, n_keys: int, kind: str, form: str) -> DataFrame:
    """Groups of one source query; its outputs are the keys and then the measure, if there is one."""
    frames, links = fragment_frames(catalog, sq), links_of(sq)
    keys, measure = sq.outputs[:n_keys], sq.outputs[n_keys] if len(sq.outputs) > n_keys else None
    parts, counts = [], []
    for at, g in enumerate(components(sq.fragments(), links)):
        own = [F.col(column_of(a, c)).cast(t).alias(name) for name, a, c, t in keys if (a, owner(c)) in g]
        n = f"grouping_n{at}"
        counts.append(n)
        aggregates = [F.count("*").cast(WIDE).alias(n)]
        if measure and (measure[1], owner(measure[2])) in g:
            column = F.col(column_of(measure[1], measure[2]))
            found = {"count": F.count(column).cast(WIDE), "sum": F.sum(column.cast("decimal(18,2)")).cast("decimal(38,2)"), "min": F.min(column), "max": F.max(column)}[kind]
            aggregates.append(found.alias("grouping_own"))
            own_count = n
        joined = join_all(frames, g, links)
        parts.append(joined.groupBy(*own).agg(*aggregates) if own else joined.agg(*aggregates).where(F.col(n) > 0))
    rows = reduce(DataFrame.crossJoin, sorted(parts, key=lambda p: len(p.columns)))
    others = [c for c in counts if not measure or c != own_count]
    times = reduce(lambda a, b: (a * b).cast(WIDE), map(F.col, others), F.lit(1).cast(WIDE))
    value = times if not measure else (F.col("grouping_own") * times).cast("decimal(38,2)" if kind == "sum" else WIDE) if kind in ("count", "sum") else F.col("grouping_own")
    names = [name for name, *_ in keys]
    rows = rows.select(*names, value.alias("value"))
    total = {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max}[kind]("value")
    total = total.cast("bigint") if kind == "count" else total.cast("decimal(38,2)") if kind == "sum" else total
    grouped = {"groupby": rows.groupBy, "rollup": rows.rollup, "cube": rows.cube}[form](*names)
    flag = F.lit(0).cast("bigint") if form == "groupby" else F.grouping_id().cast("bigint")
    found = grouped.agg(flag.alias("grouping_id"), total.alias("value"))
    if form == "groupby":
        return found
    # The grand total is there for no rows too; a row that stands for it gives way to what was found.
    kinds = {f.name: f.dataType for f in found.schema}
    nothing = catalog.spark.range(1).select(*(F.lit(None).cast(kinds[n]).alias(n) for n in names), F.lit((1 << len(names)) - 1).cast("bigint").alias("grouping_id"), F.lit(0 if kind == "count" else None).cast(kinds["value"]).alias("value"))
    return found.unionByName(nothing).groupBy(*names, "grouping_id").agg(F.max("value").alias("value"))


def grouped(query: Query, schema: TargetSchema, mappings: list[Mapping], catalog: Catalog, by: list[str], kind: str = "count", measure: str | None = None, form: str = "groupby", having: str | None = None) -> Answer:
    """Answer of `kind`(measure) by the attributes, each 'Alias.attr'; form: groupby, rollup or cube; having: SQL on value.

    One source query for each group of mappings that agree on all attributes read.
    """
    if kind not in KINDS or kind != "count" and measure is None:
        raise ValueError(f"cannot aggregate {kind} of {measure}")
    reading = replace(query, aggregate=None).select(*by, *([measure] if measure else []))
    reps = reps_of(reading, schema, mappings)
    branches = []
    for rep in reps:
        sq = rewrite(reading, schema, rep.mapping)
        if not sq.open:
            frame = _one(sq, catalog, len(by), kind, form)
            branches.append((frame.where(having) if having else frame, rep.probability))
    if not branches:
        raise ValueError("no mapping has partners for all attributes")
    return Answer(combine(branches), Stats(reps=len(reps), source_queries=len(branches)), branches)


def distribution(answer: Answer, edges: list[float], column: str = "value") -> DataFrame:
    """Histogram of an aggregate answer: (bin, low, high, mass) for the bins between consecutive edges, high left out."""
    bins = [F.struct(F.lit(k).alias("bin"), F.lit(float(a)).alias("low"), F.lit(float(b)).alias("high")) for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False))]
    v = F.col(column).cast("double")
    cells = answer.df.select(v.alias("v"), "probability", F.inline(F.array(*bins)))
    return cells.groupBy("bin", "low", "high").agg(F.coalesce(F.sum(F.when((F.col("v") >= F.col("low")) & (F.col("v") < F.col("high")), F.col("probability"))), F.lit(0)).cast("double").alias("mass"))


def tail(answer: Answer, above: float, column: str = "value") -> DataFrame:
    """The probability that an aggregate's value is above a number."""
    return answer.df.agg(F.coalesce(F.sum(F.when(F.col(column).cast("double") > above, F.col("probability"))), F.lit(0)).cast("double").alias("mass"))
