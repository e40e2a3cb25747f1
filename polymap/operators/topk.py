"""Top-k answers with probability bounds: leaves are absorbed until the winners cannot change.

A held tuple has a lower bound, the mass of the leaves that gave it, and an upper bound: that plus the mass
not yet visited ('tight'), or what was not yet visited when it was first held ('frozen'). Tuples that are new
when the mass not yet visited cannot pass the k-th lower bound are not held. The walk stops when neither an
unseen tuple nor a held one outside the first k can pass the k-th lower bound. Leaves are taken in batches of
growing size; what is held is stored after each, so that every leaf is run once.
"""

from __future__ import annotations

from decimal import Decimal
from itertools import islice

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.trace import Trace
from .answers import Answer, combine, nothing
from .compile import MASS


def decided(lower: list[Decimal], outside: list[Decimal], unseen: Decimal, k: int, strict: bool) -> tuple[Decimal, bool]:
    """(k-th lower bound or 0, whether the walk may stop).

    lower: lower bounds of the first k held tuples; outside: upper bounds of the other held tuples.
    """
    threshold = lower[k - 1] if len(lower) >= k else Decimal(0)
    passed = (lambda x: x >= threshold) if strict else (lambda x: x > threshold)
    done = unseen == 0 or (len(lower) >= k and not passed(unseen) and not any(map(passed, outside)))
    return threshold, done


def _mass(value: Decimal) -> Column:
    return F.lit(str(value)).cast(MASS)


def _same(a: DataFrame, b: DataFrame, names: list[str]) -> list[Column]:
    return [a[c].eqNullSafe(b[c]) for c in names]


def bounded(trace: Trace, k: int, visit: str = "depth", ties: str = "ordered", refine: bool = False, bounds: str = "tight", batch: int | None = None) -> Answer:
    """The k most probable tuples: `probability` is their lower bound, `upper` their upper bound; both exact if refine.

    batch: leaves at a time; doubling by default. history in stats.log: (leaves visited, mass visited,
    threshold, mass unseen) after each batch.
    """
    leaves, strict = trace.walk(visit), ties == "ordered"
    unseen, size, threshold, held, done = Decimal(1), batch or 1, Decimal(0), None, False
    visited, order = 0, []
    while not done:
        taken = list(islice(leaves, size))
        if not taken:
            break
        before, unseen = unseen, unseen - sum((m for _, m in taken), Decimal(0))
        visited, size = visited + len(taken), size if batch else 2 * size
        found = [(df, m) for _, df, m in trace.answers([leaf for leaf, _ in taken if leaf is not None])]
        if found:
            # A tuple that is new now has the mass unseen before at most.
            open_to_new = held is None or not trace.stats.log or before > threshold or strict and before >= threshold
            held = trace.shared.store([_absorbed(held, combine(found), before, open_to_new)])[0]
            order = [F.desc("lower"), *(F.asc_nulls_first(c) for c in held.columns if c not in ("lower", "first_unseen"))]
        lower, outside = _bounds(held, order, unseen, k, bounds) if held is not None else ([], [])
        threshold, done = decided(lower, outside, unseen, k, strict)
        trace.stats.log.append((visited, 1 - unseen, threshold, unseen))
    trace.stats.leaves = visited
    if held is None:
        return Answer(nothing(trace.catalog.spark, trace.query, trace.schema).withColumn("upper", _mass(Decimal(0))), trace.stats, shared=trace.shared)
    names = [c for c in held.columns if c not in ("lower", "first_unseen")]
    winners = held.orderBy(*order).limit(k).select(*names, F.col("lower").alias("probability"), _upper(unseen, bounds).alias("upper"))
    if refine and unseen > 0:
        rest = [(df, m) for _, df, m in trace.answers([leaf for leaf, _ in leaves if leaf is not None])]
        winners = trace.shared.store([winners.drop("upper")])[0]
        if rest:
            more = combine(rest).withColumnRenamed("probability", "more")
            both = winners.join(F.broadcast(more.join(F.broadcast(winners), _same(more, winners, names), "left_semi")), _same(winners, more, names), "left")
            winners = both.select(*(winners[c] for c in names), (F.col("probability") + F.coalesce("more", _mass(Decimal(0)))).cast(MASS).alias("probability"))
        winners = winners.withColumn("upper", F.col("probability"))
    elif refine:
        winners = winners.withColumn("upper", F.col("probability"))
    return Answer(winners, trace.stats, shared=trace.shared)


def _upper(unseen: Decimal, bounds: str) -> Column:
    return (F.col("lower") + _mass(unseen)).cast(MASS) if bounds == "tight" else F.greatest("lower", "first_unseen")


def _bounds(held: DataFrame, order: list[Column], unseen: Decimal, k: int, bounds: str) -> tuple[list[Decimal], list[Decimal]]:
    """Lower bounds of the first k held tuples, and the greatest upper bound of the others; k rows come back."""
    if bounds == "tight":  # the next tuple has the greatest upper bound of those outside
        first = [r["lower"] for r in held.orderBy(*order).limit(k + 1).select("lower").collect()]
        return first[:k], [x + unseen for x in first[k:]]
    top = held.orderBy(*order).limit(k)
    first = [r["lower"] for r in top.select("lower").collect()]
    names = [c for c in held.columns if c not in ("lower", "first_unseen")]
    renamed = top.select(*(F.col(c).alias(f"top_{c}") for c in names))
    rest = held.join(F.broadcast(renamed), [held[c].eqNullSafe(renamed[f"top_{c}"]) for c in names], "left_anti")
    most = rest.agg(F.max(_upper(unseen, bounds))).first()[0]
    return first, [] if most is None else [most]


def _absorbed(held: DataFrame | None, found: DataFrame, before: Decimal, open_to_new: bool) -> DataFrame:
    """What is held after some leaves: masses of equal tuples add up, and new tuples come in while they may win."""
    new = found.withColumnRenamed("probability", "lower").withColumn("first_unseen", _mass(before))
    if held is None:
        return new
    names = [c for c in held.columns if c not in ("lower", "first_unseen")]
    rows = held.withColumn("old", F.lit(True)).unionByName(new.withColumn("old", F.lit(False)), allowMissingColumns=True)
    names += [c for c in new.columns if c not in held.columns]
    merged = rows.groupBy(*names).agg(F.sum("lower").cast(MASS).alias("lower"), F.max("first_unseen").alias("first_unseen"), F.bool_or("old").alias("old"))
    return (merged if open_to_new else merged.where("old")).drop("old")


def history(leaves: list[tuple[Decimal, set]], k: int, ties: str = "any", bounds: str = "tight") -> list[tuple]:
    """The run on given leaves: (unseen bound, threshold, {tuple: (lower, upper)}) after each, until it stops."""
    lower: dict = {}
    first: dict = {}
    unseen, out, threshold = sum((m for m, _ in leaves), Decimal(0)), [], Decimal(0)
    for mass, tuples in leaves:
        for t in tuples:
            if t in lower or unseen > threshold:  # a new tuple that could not win is not held
                first.setdefault(t, unseen)
                lower[t] = lower.get(t, Decimal(0)) + mass
        unseen -= mass
        upper = {t: p + unseen if bounds == "tight" else max(p, first[t]) for t, p in lower.items()}
        ranked = sorted(lower, key=lambda t: (-lower[t], str(t)))
        threshold, done = decided([lower[t] for t in ranked[:k]], [upper[t] for t in ranked[k:]], unseen, k, ties == "ordered")
        out.append((unseen, threshold, {t: (lower[t], upper[t]) for t in ranked}))
        if done:
            break
    return out
