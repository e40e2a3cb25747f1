"""Source queries to DataFrames.

Products are factored before any DataFrame exists. Fragments that join predicates connect form a component;
components are independent of each other. Of a component that nothing is read from, only whether it is empty
matters to a set of tuples, and only its count to an aggregate: so no product of tables is ever built unless
the answer itself is one. `factor=False` builds the literal products.
"""

from __future__ import annotations

from decimal import Decimal
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.rewrite import Fragment, SourceQuery, owner
from ..sources.catalog import FOREIGN_KEYS, Catalog

MASS = "decimal(20,10)"
WIDE = "decimal(38,0)"


def column_of(alias: str, source: str) -> str:
    return f"{alias.lower()}__{source.replace('.', '__')}"


def predicate(column: Column, kind: T.DataType, op: str, value: object) -> Column:
    """A predicate with its literals cast to the column's own type, so that it reaches the file scan."""
    lit = lambda v: F.lit(v).cast(kind)
    match op:
        case "=":
            return column == lit(value)
        case "<>":
            return column != lit(value)
        case "<":
            return column < lit(value)
        case "<=":
            return column <= lit(value)
        case ">":
            return column > lit(value)
        case ">=":
            return column >= lit(value)
        case "in":
            return column.isin(*(_literal(v, kind) for v in value))
        case "between":
            return column.between(lit(value[0]), lit(value[1]))
        case "like":
            return column.cast("string").like(value)
        case "rlike":
            return column.cast("string").rlike(value)
        case "isnull":
            return column.isNull()
        case "notnull":
            return column.isNotNull()
    raise ValueError(f"unknown predicate {op}")


def _literal(value: object, kind: T.DataType) -> object:
    if isinstance(kind, T.IntegralType):
        return int(value)
    return float(value) if isinstance(kind, T.FractionalType) else value


def needed_columns(sq: SourceQuery, catalog: Catalog, fragment: Fragment) -> list[str]:
    """Source columns of a fragment that are read after its selections; all of them for a source-tuple answer."""
    alias, relation = fragment
    if sq.outputs is None:
        return [f"{relation}.{c}" for c in catalog.frame(relation).columns]
    out = {c for _, a, c, _ in sq.outputs if a == alias and owner(c) == relation}
    for a, x, b, y in sq.joins:
        out |= {c for al, c in ((a, x), (b, y)) if al == alias and owner(c) == relation}
    return sorted(out)


def scan(catalog: Catalog, fragment: Fragment) -> DataFrame:
    alias, relation = fragment
    frame = catalog.frame(relation)
    return frame.select(*(F.col(c).alias(column_of(alias, f"{relation}.{c}")) for c in frame.columns))


def filtered(frame: DataFrame, selects) -> DataFrame:
    for alias, source, op, value in selects:
        name = column_of(alias, source)
        frame = frame.where(predicate(F.col(name), frame.schema[name].dataType, op, value))
    return frame


def selects_of(sq: SourceQuery, fragment: Fragment) -> list:
    return [s for s in sq.selects if (s[0], owner(s[1])) == fragment]


def fragment_frames(catalog: Catalog, sq: SourceQuery) -> dict[Fragment, DataFrame]:
    return {f: filtered(scan(catalog, f), selects_of(sq, f)) for f in sq.fragments()}


def links_of(sq: SourceQuery, cover_join: str = "product") -> list[tuple[Fragment, str, Fragment, str]]:
    """Equalities between fragments: the join predicates and, on request, foreign keys inside covers."""
    out = [((a, owner(x)), column_of(a, x), (b, owner(y)), column_of(b, y)) for a, x, b, y in sq.joins]
    if cover_join == "fk":
        for alias, relations in sq.covers:
            for (r, s), (x, y) in FOREIGN_KEYS.items():
                if r in relations and s in relations:
                    out.append(((alias, r), column_of(alias, f"{r}.{x}"), (alias, s), column_of(alias, f"{s}.{y}")))
    return out


def components(fragments: list[Fragment], links) -> list[list[Fragment]]:
    groups = [{f} for f in fragments]
    for a, _, b, _ in links:
        joined = [g for g in groups if a in g or b in g]
        groups = [g for g in groups if g not in joined] + [set().union(*joined)]
    return [sorted(g) for g in sorted(groups, key=min)]


def join_all(frames: dict[Fragment, DataFrame], group: list[Fragment], links) -> DataFrame:
    """Inner join of the fragments of a component along its equalities."""
    within = [x for x in links if x[0] in group]
    out, seen, waiting = frames[group[0]], {group[0]}, list(within)
    while waiting:
        usable = [x for x in waiting if x[0] in seen or x[2] in seen]
        a, x, b, y = usable[0]
        new = b if a in seen else a
        both = [z for z in waiting if new in (z[0], z[2]) and (z[0] in seen or z[2] in seen or z[0] == z[2])]
        if a in seen and b in seen:
            out = out.where(F.col(x) == F.col(y))
            waiting.remove(usable[0])
            continue
        on = [F.col(z[1]) == F.col(z[3]) for z in both if {z[0], z[2]} - {new} <= seen]
        out = out.join(frames[new], reduce(Column.__and__, on))
        seen.add(new)
        waiting = [z for z in waiting if z not in both]
    return out


def semi_reduce(frames: dict[Fragment, DataFrame], top: Fragment, group: list[Fragment], links) -> DataFrame | None:
    """Rows of `top` that have partners all over the component, by semi-joins; None if the links form a cycle."""
    within = [x for x in links if x[0] in group]
    if len(within) != len(group) - 1:
        return None

    def reduced(f: Fragment, above: Fragment | None) -> DataFrame:
        out = frames[f]
        for a, x, b, y in within:
            for me, mine, other, theirs in ((a, x, b, y), (b, y, a, x)):
                if me == f and other != above:
                    out = out.join(reduced(other, f).select(F.col(theirs)), F.col(mine) == F.col(theirs), "left_semi")
        return out

    return reduced(top, None)


def without_copies(sq: SourceQuery, group: list[Fragment], links) -> tuple[list[Fragment], list, set[tuple[Fragment, str]]]:
    """The fragments of a component, its links and the columns that are not null, without what joins a fragment with itself.

    A fragment that nothing is read from, linked once, on one column, with another of the same relation that has all
    of its selections: each row there is its own partner, if the column is not null. For sets of tuples only.
    """
    read = {(a, owner(c)) for _, a, c, _ in sq.outputs or ()}
    tests = {f: [s[1:] for s in selects_of(sq, f)] for f in group}
    group, within, present = list(group), [x for x in links if x[0] in group], set()
    while True:
        for f in group:
            own = [x for x in within if f in (x[0], x[2])]
            if f in read or len(own) != 1 or own[0][0] == own[0][2]:
                continue
            a, x, b, y = own[0]
            mine, theirs, other = (x, b, y) if a == f else (y, a, x)
            same = f[1] == theirs[1] and mine.removeprefix(f[0].lower()) == other.removeprefix(theirs[0].lower())
            if not same or any(s not in tests[theirs] for s in tests[f]):
                continue
            group.remove(f)
            within.remove(own[0])
            present = {p for p in present if p[0] != f} | {(theirs, other)}
            break
        else:
            return group, within, present


def tuples(sq: SourceQuery, frames: dict[Fragment, DataFrame], group: list[Fragment], links) -> DataFrame:
    """The different values that a component gives the answer; of one that nothing is read from, a row if it has any.

    Fragments that nothing is read from and that end a chain of joins are semi-joins, and what meets in a join is made distinct before.
    """
    group, within, present = without_copies(sq, group, links)
    read = {f: [column_of(a, c) for _, a, c, _ in sq.outputs if (a, owner(c)) == f] for f in group}
    names = list(dict.fromkeys(c for f in group for c in read[f]))
    met = {f: list(dict.fromkeys([*read[f], *(c for a, x, b, y in within for g, c in ((a, x), (b, y)) if g == f)])) for f in group}
    frames = {f: frames[f].where(reduce(Column.__and__, (F.col(c).isNotNull() for g, c in present if g == f), F.lit(True))) for f in group}
    if len(group) > 1:
        frames = {f: frames[f].select(*met[f]).distinct() for f in group}
    ends = len(within) == len(group) - 1  # no cycle
    while ends and len(group) > 1:
        own = {f: [x for x in within if f in (x[0], x[2])] for f in group}
        f = next((f for f in reversed(group) if len(own[f]) == 1 and not read[f]), None)
        if f is None:
            break
        ((a, x, b, y),) = own[f]
        mine, top, theirs = (x, b, y) if a == f else (y, a, x)
        frames[top] = frames[top].join(frames[f].select(mine).distinct(), F.col(theirs) == F.col(mine), "left_semi")
        group.remove(f)
        within.remove((a, x, b, y))
    frame = frames[group[0]] if len(group) == 1 else join_all(frames, group, within)
    return frame.select(*names).distinct() if names else frame.select(F.lit(1).alias("one")).limit(1).drop("one")


def counted(frames, group, links) -> DataFrame:
    return join_all(frames, group, links).agg(F.count("*").cast(WIDE).alias("n"))


def evaluate(sq: SourceQuery, catalog: Catalog, cover_join: str = "product", factor: bool = True) -> DataFrame:
    """The distinct answer tuples of one source query (one row for an aggregate)."""
    frames = fragment_frames(catalog, sq)
    links = links_of(sq, cover_join)
    groups = components(sq.fragments(), links)
    if not factor:
        whole = reduce(DataFrame.crossJoin, (join_all(frames, g, links) for g in groups))
        return _aggregate_literally(sq, whole) if sq.aggregate else _named(sq, whole).distinct() if sq.outputs else whole.distinct()
    if sq.aggregate:
        return _aggregate(sq, frames, groups, links)
    if sq.outputs is None:
        return reduce(DataFrame.crossJoin, (join_all(frames, g, links).distinct() for g in groups))
    parts = [tuples(sq, frames, g, links) for g in groups]
    return _named(sq, reduce(DataFrame.crossJoin, sorted(parts, key=lambda p: not p.columns))).distinct()


def _named(sq: SourceQuery, frame: DataFrame) -> DataFrame:
    return frame.select(*(F.col(column_of(a, c)).cast(kind).alias(name) for name, a, c, kind in sq.outputs))


def _aggregate_literally(sq: SourceQuery, whole: DataFrame) -> DataFrame:
    kind, read = sq.aggregate
    if kind == "count" and read < 0:
        return whole.agg(F.count("*").alias("value"))
    return whole.agg(_function(kind, sq.outputs[read]).alias("value"))


def _function(kind: str, output) -> Column:
    column = F.col(column_of(output[1], output[2]))
    if kind == "sum":
        return F.sum(column.cast("decimal(18,2)")).cast("decimal(38,2)")
    return {"count": F.count, "min": F.min, "max": F.max, "avg": F.avg}[kind](column)


def _aggregate(sq: SourceQuery, frames, groups, links) -> DataFrame:
    """COUNT of a product is the product of counts; SUM is the sum on its side times the counts of the others."""
    kind, read = sq.aggregate
    reads = None if read < 0 else (sq.outputs[read][1], owner(sq.outputs[read][2]))
    own, others = None, []
    for g in groups:
        if reads in g:
            own = join_all(frames, g, links).agg(_function(kind, sq.outputs[read]).alias("own"))
        else:
            others.append(counted(frames, g, links).withColumnRenamed("n", f"n{len(others)}"))
    rows = reduce(DataFrame.crossJoin, [*([own] if own is not None else []), *others])
    times = reduce(lambda a, b: (a * b).cast(WIDE), (F.col(f"n{k}") for k in range(len(others))), F.lit(1).cast(WIDE))
    if own is None:
        return rows.select(times.cast("bigint").alias("value"))
    if kind == "count":
        return rows.select((F.col("own") * times).cast("bigint").alias("value"))
    value = (F.col("own") * times).cast("decimal(38,2)") if kind == "sum" else F.col("own")
    return rows.select(F.when(times > 0, value).alias("value"))


def with_mass(frame: DataFrame, mass: Decimal) -> DataFrame:
    return frame.withColumn("mass", F.lit(str(mass)).cast(MASS))
