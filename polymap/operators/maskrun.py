"""Bitmask execution: one pass over each fragment for all reps together.

Each row carries a bit for every rep whose own query it survives. A fragment is scanned once and filtered by
the disjunction of the reps' predicates (which reaches the file scan); each selection then clears the bits of
the reps whose predicate fails. A fragment that several bundles of reps read is stored, after equal rows are merged
if the answer is a set. Joins and products take the conjunction of the masks and drop rows without a
bit. Equal answers are merged by the disjunction, which keeps set semantics inside each rep while it adds up
over reps, and the probability is the mass of the bits that are set.
"""

from __future__ import annotations

from collections import defaultdict
from decimal import Decimal
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.algebra import Query
from ..plans.rewrite import Fragment, Rep, SourceQuery, owner, rewrite
from ..sources.catalog import Catalog
from ..sources.model import TargetSchema
from .answers import Answer, Stats, nothing
from .compile import MASS, WIDE, column_of, components, links_of, needed_columns, predicate, scan
from .shared import Shared

BITS = 62  # of a long; more reps make further batches


def _bits(numbers) -> int:
    return sum(1 << k for k in numbers)


def _any(conditions: list[Column]) -> Column:
    return reduce(Column.__or__, conditions)


def fragment_masks(catalog: Catalog, fragment: Fragment, queries: dict[int, SourceQuery]) -> DataFrame:
    """Needed columns of a fragment and `mask`, the bits of the reps whose selections the row passes."""
    users = {k: sq for k, sq in queries.items() if fragment in sq.fragments()}
    frame = scan(catalog, fragment)
    kinds = {f.name: f.dataType for f in frame.schema.fields}
    test = lambda s: predicate(F.col(column_of(s[0], s[1])), kinds[column_of(s[0], s[1])], s[2], s[3])
    own = {k: [s for s in sq.selects if (s[0], owner(s[1])) == fragment] for k, sq in users.items()}
    if all(own.values()):
        frame = frame.where(_any([reduce(Column.__and__, map(test, s)) for s in dict.fromkeys(tuple(s) for s in own.values())]))
    mask = F.lit(_bits(users)).cast("long")
    by_select: dict[tuple, list[int]] = defaultdict(list)
    for k, selects in own.items():
        for s in selects:
            by_select[s].append(k)
    for s, using in by_select.items():  # each different predicate is evaluated once
        mask = mask.bitwiseAND(F.when(test(s), F.lit(-1)).otherwise(F.lit(~_bits(using))).cast("long"))
    names = sorted({column_of(fragment[0], c) for sq in users.values() for c in needed_columns(sq, catalog, fragment)})
    return frame.select(*names, mask.alias("mask")).where(F.col("mask") != 0)


def _joined(frames: dict[Fragment, DataFrame], group: list[Fragment], links) -> DataFrame:
    within = [x for x in links if x[0] in group]
    out, seen, waiting = frames[group[0]], {group[0]}, list(within)
    while waiting:
        a, x, b, y = next(z for z in waiting if z[0] in seen or z[2] in seen)
        new = b if a in seen else a
        usable = [z for z in waiting if {z[0], z[2]} <= seen | {new} and new in (z[0], z[2])]
        on = reduce(Column.__and__, (F.col(z[1]) == F.col(z[3]) for z in usable))
        if new in seen:
            out = out.where(on)
        else:
            out = out.join(frames[new].withColumnRenamed("mask", "other"), on).withColumn("mask", F.col("mask").bitwiseAND(F.col("other"))).drop("other").where(F.col("mask") != 0)
        seen.add(new)
        waiting = [z for z in waiting if z not in usable]
    return out


def _bundles(queries: dict[int, SourceQuery]) -> list[list[int]]:
    """Reps that differ in their selections only."""
    out: dict[tuple, list[int]] = defaultdict(list)
    for k, sq in queries.items():
        out[sq.covers, sq.joins, sq.outputs, sq.aggregate].append(k)
    return list(out.values())


def _probability(reps: dict[int, Rep]) -> Column:
    """Mass of the set bits, in chunks that keep generated code small."""
    terms = [F.when(F.getbit("mask", F.lit(k)) == 1, F.lit(str(r.probability)).cast(MASS)).otherwise(F.lit("0").cast(MASS)) for k, r in reps.items()]
    return F.aggregate(F.array(*terms), F.lit("0").cast(MASS), lambda a, x: (a + x).cast(MASS))


def _read_once(masks: dict[Fragment, DataFrame], queries: dict[int, SourceQuery], query: Query, shared: Shared) -> dict[Fragment, DataFrame]:
    """Fragments that several bundles read, stored; below an aggregate only those that all reps select from.

    (Without a selection the rows of a whole relation would be written; they are only worth it merged.)
    """
    bundles = _bundles(queries)
    often = [f for f in masks if sum(f in queries[b[0]].fragments() for b in bundles) > 1]
    merged = {}
    for f in often:
        names = [c for c in masks[f].columns if c != "mask"]
        if not query.aggregate:
            merged[f] = masks[f].groupBy(*names).agg(F.bit_or("mask").alias("mask")).where(F.col("mask").isNotNull())
        elif all(any((s[0], owner(s[1])) == f for s in sq.selects) for sq in queries.values() if f in sq.fragments()):
            merged[f] = masks[f]
    return masks | dict(zip(merged, shared.store(list(merged.values())), strict=True))


def _batch(query: Query, schema: TargetSchema, reps: dict[int, Rep], catalog: Catalog, scope: str, cover_join: str, shared: Shared) -> tuple[DataFrame, DataFrame] | None:
    """(answer tuples with their mass, the mass of the reps that have one)."""
    queries = {k: sq for k, r in reps.items() if not (sq := rewrite(query, schema, r.mapping, scope)).open}
    if not queries:
        return None
    fragments = sorted({f for sq in queries.values() for f in sq.fragments()})
    masks = _read_once({f: fragment_masks(catalog, f, queries) for f in fragments}, queries, query, shared)
    found = []
    for bundle in _bundles(queries):
        sq, bits = queries[bundle[0]], _bits(bundle)
        whole = sum(sq2.covers == sq.covers for sq2 in queries.values()) == len(queries)
        frames = {f: masks[f] if whole and len(bundle) == len(queries) else masks[f].withColumn("mask", F.col("mask").bitwiseAND(F.lit(bits).cast("long"))).where(F.col("mask") != 0) for f in sq.fragments()}
        links = links_of(sq, cover_join)
        groups = components(sq.fragments(), links)
        found.append(_aggregated(sq, bundle, frames, groups, links, reps) if sq.aggregate else _tuples(sq, frames, groups, links))
    rows = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), found)
    if query.aggregate:
        known = sum((reps[k].probability for k in queries), Decimal(0))
        return rows, catalog.spark.range(1).select(F.lit(str(known)).cast(MASS).alias("m"))
    names = [c for c in rows.columns if c != "mask"]
    merged = rows.groupBy(*names).agg(F.bit_or("mask").alias("mask"))
    some = rows.agg(F.coalesce(F.bit_or("mask"), F.lit(0).cast("long")).alias("mask")).select(_probability(reps).alias("m"))
    return merged.select(*names, _probability(reps).alias("mass")), some


def _tuples(sq: SourceQuery, frames, groups, links) -> DataFrame:
    parts = []
    for g in groups:
        names = [c for c in dict.fromkeys(column_of(a, c) for _, a, c, _ in sq.outputs or () if (a, owner(c)) in g)]
        joined = _joined(frames, g, links)
        if sq.outputs is None:
            names = [c for c in joined.columns if c != "mask"]
        parts.append(joined.groupBy(*names).agg(F.bit_or("mask").alias("mask")).where(F.col("mask").isNotNull()))
    def crossed(a: DataFrame, b: DataFrame) -> DataFrame:
        return a.crossJoin(b.withColumnRenamed("mask", "other")).withColumn("mask", F.col("mask").bitwiseAND(F.col("other"))).drop("other").where(F.col("mask") != 0)

    rows = reduce(crossed, sorted(parts, key=lambda p: -len(p.columns)))
    if sq.outputs is None:
        return rows
    return rows.select(*(F.col(column_of(a, c)).cast(kind).alias(name) for name, a, c, kind in sq.outputs), "mask")


def _aggregated(sq: SourceQuery, bundle: list[int], frames, groups, links, reps: dict[int, Rep]) -> DataFrame:
    """(value, mass) for each rep of a bundle: conditional aggregates of all reps in one pass over a component."""
    kind, read = sq.aggregate
    reads = None if read < 0 else (sq.outputs[read][1], owner(sq.outputs[read][2]))
    rows, times, own = [], defaultdict(lambda: F.lit(1).cast(WIDE)), False
    for n, g in enumerate(groups):
        joined = _joined(frames, g, links)
        here = reads in g
        own = own or here
        column = F.col(column_of(sq.outputs[read][1], sq.outputs[read][2])) if here else F.lit(1)
        column = column.cast("decimal(18,2)") if here and kind == "sum" else column
        function = {"sum": F.sum, "min": F.min, "max": F.max, "avg": F.avg, "count": F.count}[kind] if here else F.count
        name = "own" if here else f"n{n}"
        rows.append(joined.agg(*(function(F.when(F.getbit("mask", F.lit(k)) == 1, column)).alias(f"{name}_{k}") for k in bundle)))
        if not here:
            for k in bundle:
                times[k] = (times[k] * F.col(f"n{n}_{k}").cast(WIDE)).cast(WIDE)
    def value(k: int) -> Column:
        if not own:
            return times[k].cast("bigint")
        if kind == "count":
            return (F.col(f"own_{k}") * times[k]).cast("bigint")
        x = (F.col(f"own_{k}").cast("decimal(38,2)") * times[k]).cast("decimal(38,2)") if kind == "sum" else F.col(f"own_{k}")
        return F.when(times[k] > 0, x)

    pairs = F.array(*(F.struct(value(k).alias("value"), F.lit(str(reps[k].probability)).cast(MASS).alias("mass")) for k in bundle))
    return reduce(DataFrame.crossJoin, rows).select(F.inline(pairs))


def mask_answer(query: Query, schema: TargetSchema, reps: list[Rep], catalog: Catalog, scope: str = "alias", cover_join: str = "product", hold: str = "auto") -> Answer:
    stats = Stats(reps=len(reps))
    shared, batches = Shared(catalog, stats, hold), []
    for at in range(0, len(reps), BITS):
        rows = _batch(query, schema, dict(enumerate(reps[at : at + BITS])), catalog, scope, cover_join, shared)
        if rows is not None:
            batches.append(rows)
    stats.source_queries = len(batches)
    if not batches:
        return Answer(nothing(catalog.spark, query, schema), stats, [], Decimal(1))
    union = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), [rows for rows, _ in batches])
    names = [c for c in union.columns if c != "mass"]
    answer = union.groupBy(*names).agg(F.sum("mass").cast(MASS).alias("probability"))
    return Answer(answer, stats, [], Decimal(0), shared=shared, some=[some for _, some in batches])
