"""Any DataFrame program as a target query, run inside each possible mapping.

The program gets the target relations that it reads as DataFrames of target attributes and returns one DataFrame.
So computed columns, outer, semi, anti and theta joins, subqueries, windows, further aggregates and limits need no
operators of their own: they are Spark's. Mappings that agree on all attributes read are one group and run once;
a relation that becomes the same source columns in several groups is the same frame, so its exchanges are reused.

Defined cases: a mapping in which an attribute read has no partner gives no tuple; equal tuples of one mapping
count once; a limit needs a total order in the program, or methods and reruns may differ.
"""

from __future__ import annotations

from collections.abc import Callable
from decimal import Decimal
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.algebra import Project, Query
from ..plans.rewrite import owner, reps_of, rewrite
from ..sources.catalog import FOREIGN_KEYS, Catalog
from ..sources.model import Mapping, TargetSchema
from .answers import Answer, Stats, combine

#: Side of a product inside a cover: beyond this many estimated bytes it is refused, not broadcast.
SMALL_SIDE = 16 * 2**20

Program = Callable[[dict[str, DataFrame]], DataFrame]


def read(**relations: tuple[str, str]) -> Query:
    """What a program reads: alias=(target relation, 'attribute attribute ...')."""
    query = Query(tuple((alias, relation) for alias, (relation, _) in relations.items()))
    columns = tuple((alias, f"{relation}.{a}") for alias, (relation, names) in relations.items() for a in names.split())
    return Query(query.aliases, projection=Project(columns).columns)


def _covered(catalog: Catalog, relations: tuple[str, ...], columns: dict[str, list[str]]) -> DataFrame:
    """The relations that stand for one alias, joined along foreign keys; a product only with small sides."""
    keys = {pair: on for pair, on in FOREIGN_KEYS.items() if set(pair) <= set(relations)}
    wanted = {r: {*columns[r], *(c for (a, b), (x, y) in keys.items() for s, c in ((a, x), (b, y)) if s == r)} for r in relations}
    frames = {r: catalog.frame(r).select(*(F.col(c).alias(f"{r}.{c}") for c in sorted(wanted[r]))) for r in relations}
    order = sorted(relations, key=lambda r: -catalog.bytes_of(r))
    out, seen = frames[order[0]], {order[0]}
    while len(seen) < len(relations):
        linked = [r for r in order if r not in seen and any({r} < set(pair) <= seen | {r} for pair in keys)]
        new = linked[0] if linked else next(r for r in order if r not in seen)
        on = [F.col(f"`{a}.{x}`") == F.col(f"`{b}.{y}`") for (a, b), (x, y) in keys.items() if new in (a, b) and {a, b} <= seen | {new}]
        if not on:
            size = int(str(frames[new]._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
            if size > SMALL_SIDE:
                raise ValueError(f"no foreign key leads from {sorted(seen)} to {new}, and it is too large for a product")
        out = out.join(frames[new], reduce(Column.__and__, on)) if on else out.crossJoin(F.broadcast(frames[new]))
        seen.add(new)
    return out


def worlds(program: Program, reading: Query, schema: TargetSchema, mappings: list[Mapping], catalog: Catalog) -> Answer:
    """The distinct tuples that a program gives in each mapping, with the mass of the mappings that give them."""
    reps = reps_of(reading, schema, mappings)
    made: dict[tuple, DataFrame] = {}
    branches, members = [], []
    for rep in reps:
        sq = rewrite(reading, schema, rep.mapping)
        if sq.open:
            continue
        frames = {}
        for alias, relations in sq.covers:
            chosen = [(t.split(".")[1], rep.mapping.partner[t], schema.type_of(t)) for a, t in reading.projection if a == alias]
            key = (relations, tuple(chosen))
            if key not in made:
                columns = {r: [s.split(".")[1] for _, s, _ in chosen if owner(s) == r] for r in relations}
                made[key] = _covered(catalog, relations, columns).select(*(F.col(f"`{s}`").cast(kind).alias(name) for name, s, kind in chosen))
            frames[alias] = made[key].alias(alias)
        found = program(frames)
        if branches and found.columns != branches[0][0].columns:
            raise ValueError(f"the program gives {found.columns} in one mapping and {branches[0][0].columns} in another")
        branches.append((found.distinct(), rep.probability))
        members.append(rep.members)
    if not branches:
        raise ValueError("no mapping has partners for all attributes read")
    known = sum((p for _, p in branches), Decimal(0))
    return Answer(combine(branches), Stats(reps=len(reps), source_queries=len(branches)), branches, 1 - known, members)
