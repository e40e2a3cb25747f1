"""evaluate(): one entry for all methods. Every method gives the same answer; they differ in what they run."""

from __future__ import annotations

import gc
import time
from dataclasses import replace
from decimal import Decimal
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.algebra import Query
from ..plans.global_plan import search
from ..plans.rewrite import Rep, SourceQuery, reps_of, rewrite
from ..plans.trace import Trace
from ..sources.catalog import Catalog
from ..sources.durable import discard, durable, measured_broadcasts
from ..sources.model import Mapping, TargetSchema
from .answers import Answer, Stats, combine, nothing, scans_in
from .compile import MASS, evaluate as run_source
from .maskrun import mask_answer
from .shared import Shared
from .topk import bounded

METHODS = ("operator_sharing", "query_sharing", "per_mapping", "distinct_source", "global_plan", "best", "mask", "topk", "topk_exact")

#: Options with their values, the default first; None: any value.
OPTIONS: dict[str, tuple | None] = {
    "strategy": ("sef", "snf", "random", "sef_cost"), "weight": ("reps", "members", "mass"), "how": ("trie", "hash"), "scope": ("alias", "all"),
    "cover_join": ("product", "fk"), "unmatched": ("empty", "null"), "duplicates": ("merge", "keep"), "factor": (True, False), "null_answer": (False, True),
    "probe": (True, False), "hold": ("auto", "memory", "never"), "submit": ("union", "sequential"), "inner": ("per_mapping", "global_plan", "operator_sharing"),
    "ties": ("ordered", "any"), "visit": ("depth", "mass"), "refine": (False, True), "bounds": ("tight", "frozen"), "counts": ("long", "wide"), "seed": None, "budget_s": None, "k": None, "batch": None,
}
DEFAULTS = {name: values[0] for name, values in OPTIONS.items() if values} | {"seed": 0, "budget_s": 60.0, "k": 10, "batch": None}
_WHOLE = {"scope", "cover_join", "unmatched", "duplicates", "factor", "null_answer", "submit"}
SIDE_BY_SIDE = 8  # source queries in a job that adds their tuples to those of the ones before
UNITS = Decimal(10) ** 10  # of a mass, which has ten digits
_TRACE = {"strategy", "weight", "seed", "how", "scope", "probe", "hold"}
USES: dict[str, set[str]] = {
    "operator_sharing": _TRACE | (_WHOLE - {"unmatched"}) | {"counts"}, "query_sharing": _WHOLE | {"how", "inner", "budget_s", "hold"}, "per_mapping": _WHOLE, "distinct_source": _WHOLE, "best": _WHOLE,
    "global_plan": (_WHOLE - {"unmatched", "factor", "cover_join"}) | {"budget_s", "hold"}, "mask": {"how", "scope", "cover_join", "null_answer", "hold"},
    "topk": _TRACE | {"k", "ties", "visit", "refine", "bounds", "batch"}, "topk_exact": _TRACE | {"k", "inner", "cover_join", "factor"},
}


def checked(method: str, options: dict) -> dict:
    """All options with their values; what a method cannot honour is refused."""
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    for name, value in options.items():
        if name not in OPTIONS:
            raise ValueError(f"unknown option {name}")
        if OPTIONS[name] is not None and value not in OPTIONS[name]:
            raise ValueError(f"{name} is one of {OPTIONS[name]}, not {value!r}")
        if name not in USES[method] and value != DEFAULTS[name]:
            raise ValueError(f"{method} has no option {name}")
    return DEFAULTS | options


def singles(mappings: list[Mapping]) -> list[Rep]:
    return [Rep(k, m, (m.id,), m.probability) for k, m in enumerate(mappings)]


def operators_of(sq: SourceQuery) -> int:
    """Source operators of one query run by itself: selections, products and joins, projection, aggregate."""
    if sq.open:
        return 0
    return len(sq.selects) + len(sq.joins) + max(0, len(sq.covers) - 1) + bool(sq.outputs and not (sq.aggregate and len(sq.outputs) == 1)) + (sq.aggregate is not None)


def evaluate(query: Query, schema: TargetSchema, mappings: list[Mapping], catalog: Catalog, method: str = "operator_sharing", **options) -> Answer:
    """Answer a target query over uncertain mappings; options as in OPTIONS, those that a method uses as in USES.

    The answer has the query's columns (or source columns, prefixed by alias and relation, if it projects
    none) and `probability`; bounded top-k has `upper` as well. unmatched='empty': a mapping in which an
    attribute of the query has no partner gives the null answer; 'null': it gives nulls for projected
    attributes and no tuple for a predicate. counts='wide': a count has 38 digits, as one of a product may not fit a long.
    """
    o = checked(method, options)
    begun = time.perf_counter()
    whole = {"cover_join": o["cover_join"], "factor": o["factor"]}
    answer = _evaluated(query, schema, mappings, catalog, method, o, whole)
    answer.stats.plan_ms = 1000 * (time.perf_counter() - begun)
    return _with_null_answer(answer) if o["null_answer"] else answer


def _trace(query: Query, schema: TargetSchema, mappings: list[Mapping], catalog: Catalog, o: dict) -> Trace:
    return Trace(query, schema, reps_of(query, schema, mappings, o["how"], o["scope"]), catalog, o["strategy"], o["weight"], o["seed"], o["scope"], o["probe"], o["hold"])


def _evaluated(query: Query, schema: TargetSchema, mappings: list[Mapping], catalog: Catalog, method: str, o: dict, whole: dict) -> Answer:
    if o["unmatched"] == "null":
        return _with_nulls(query, schema, _reps(query, schema, mappings, method, o), catalog, o["scope"], whole, o)
    if method == "topk":
        return bounded(_trace(query, schema, mappings, catalog, o), o["k"], o["visit"], o["ties"], o["refine"], o["bounds"], o["batch"])
    if method == "topk_exact":
        inner = {n: o[n] for n in USES[o["inner"]] & USES["topk_exact"] - {"inner", "k"}}
        found = evaluate(query, schema, mappings, catalog, o["inner"], **inner)
        return Answer(found.ranked(o["k"]), found.stats, found.branches, found.empty_mass, found.members, found.shared)
    if method == "mask":
        return mask_answer(query, schema, reps_of(query, schema, mappings, o["how"], o["scope"]), catalog, o["scope"], o["cover_join"], o["hold"])
    stats, shared = Stats(), None
    if method == "operator_sharing":
        trace = _trace(query, schema, mappings, catalog, o)
        leaves = trace.leaves()
        trace.shared.wide = o["counts"] == "wide"
        stats, shared = trace.stats, trace.shared
        if o["factor"] and o["cover_join"] == "product":
            found = trace.answers(leaves)
        else:  # the joins inside covers are not operators of the query: each leaf is one whole source query
            found = [(k, run_source(trace.source(s), catalog, **whole), s.mass) for k, s in enumerate(leaves)]
        branches, members = [(df, p) for _, df, p in found], [tuple(sorted(m for r in leaves[k].reps for m in r.members)) for k, _, _ in found]
    else:
        weighed = _weighed(query, schema, mappings, method, o)
        stats.reps = len(weighed)
        ready = [(sq, p, ids) for sq, p, ids in weighed if not sq.open]
        members = [ids for _, _, ids in ready]
        if method == "global_plan" or method == "query_sharing" and o["inner"] == "global_plan":
            plan = search([sq for sq, _, _ in ready], o["budget_s"])
            stats.source_ops = plan.operators
            shared = Shared(catalog, stats, o["hold"])
            found = plan.answers(shared, [(sq, p) for sq, p, _ in ready])
            branches, members = [(df, p) for _, df, p in found], [members[k] for k, _, _ in found]
        else:
            stats.source_ops = sum(operators_of(sq) for sq, _, _ in weighed)
            branches = [(run_source(sq, catalog, **whole), p) for sq, p, _ in ready]
    stats.source_queries = len(branches)
    known, folded = sum((p for _, p in branches), Decimal(0)), None
    if o["submit"] == "sequential":
        stats.scans += sum(scans_in(df) for df, _ in branches)
        if branches and o["duplicates"] == "merge":
            folded = _folded(branches)
        else:
            _store_each(branches)
    frame = folded or (combine(branches, o["duplicates"]) if branches else nothing(catalog.spark, query, schema))
    return Answer(frame, stats, branches, 1 - known, members, shared)


def _reps(query: Query, schema: TargetSchema, mappings: list[Mapping], method: str, o: dict) -> list[Rep]:
    if method == "best":
        return singles(mappings[:1])
    return reps_of(query, schema, mappings, o["how"], o["scope"]) if method == "query_sharing" else singles(mappings)


def _weighed(query: Query, schema: TargetSchema, mappings: list[Mapping], method: str, o: dict) -> list[tuple[SourceQuery, Decimal, tuple[int, ...]]]:
    """The source queries that a method runs, each with its mass and its mappings."""
    if method in ("distinct_source", "global_plan"):
        out: dict[SourceQuery, list[Mapping]] = {}
        for m in mappings:
            out.setdefault(rewrite(query, schema, m, o["scope"]), []).append(m)
        return [(sq, sum((m.probability for m in ms), Decimal(0)), tuple(m.id for m in ms)) for sq, ms in out.items()]
    return [(rewrite(query, schema, r.mapping, o["scope"]), r.probability, r.members) for r in _reps(query, schema, mappings, method, o)]


def _store_each(branches: list[tuple[DataFrame, Decimal]]) -> None:
    """One job for each source query, its result cut from its lineage in the checkpoint folder.

    A frame is let go as soon as its result is stored: as long as it lives, the driver holds what it has broadcast.
    """
    for k in range(len(branches)):
        with measured_broadcasts(branches[k][0].sparkSession):
            branches[k] = durable(branches[k][0]), branches[k][1]


def _folded(branches: list[tuple[DataFrame, Decimal]]) -> DataFrame:
    """combine() of source queries that run a few at a time, with one stored result: the tuples so far and their mass.

    The result before it is deleted, and the shuffle files of its job go with the driver's garbage; so the disk that
    is taken does not grow with the number of source queries. The branches are left as they are, to be run again.
    """
    held, spark = None, branches[0][0].sparkSession
    names = list(dict.fromkeys(c for df, _ in branches for c in df.columns))
    for k in range(0, len(branches), SIDE_BY_SIDE):
        rows = [df.withColumn("units", F.lit(int((p * UNITS).to_integral_value())).cast("long")) for df, p in branches[k : k + SIDE_BY_SIDE]]
        union = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), [*([held] if held is not None else []), *rows])
        with measured_broadcasts(spark):
            stored = durable(union.groupBy(*(c for c in union.columns if c != "units")).agg(F.sum("units").alias("units")))
        if held is not None:
            discard(held)
        held, rows, union = stored, None, None
        gc.collect()
        spark.sparkContext._jvm.System.gc()
    return held.select(*names, (F.col("units").cast("decimal(20,0)") * F.lit(1 / UNITS)).cast(MASS).alias("probability"))


def _with_null_answer(answer: Answer) -> Answer:
    """Add the row that stands for no answer, with its mass, and a flag to tell it from a tuple of nulls."""
    rest = answer.null_mass().where(F.col("null_mass") > 0).select(*(F.lit(None).cast(answer.df.schema[c].dataType).alias(c) for c in answer.columns()), F.col("null_mass").cast(MASS).alias("probability"), F.lit(True).alias("is_null_answer"))
    answer.df = answer.df.withColumn("is_null_answer", F.lit(False)).unionByName(rest)
    return answer


def _with_nulls(query: Query, schema: TargetSchema, reps: list[Rep], catalog: Catalog, scope: str, whole: dict, o: dict) -> Answer:
    """Each rep runs without the projected attributes that have no partner; these are null in its tuples."""
    branches, members = [], []
    for rep in reps:
        read = {a for x in [*((s.attribute,) for s in query.selects), *((j.left_attribute, j.right_attribute) for j in query.joins)] for a in x}
        missing = [c for c in query.projection or () if c[1] not in rep.mapping.partner]
        if any(a not in rep.mapping.partner for a in read) or query.aggregate and query.aggregate.column and query.aggregate.column[1] not in rep.mapping.partner:
            continue
        kept = tuple(c for c in query.projection or () if c not in missing)
        sq = rewrite(replace(query, projection=kept) if missing else query, schema, rep.mapping, scope)
        frame = run_source(sq, catalog, **whole)
        for _, a in missing:
            frame = frame.withColumn(a.split(".")[1], F.lit(None).cast(schema.type_of(a)))
        names = [a.split(".")[1] for _, a in query.projection] if missing else frame.columns
        branches.append((frame.select(*names), rep.probability))
        members.append(rep.members)
    if o["submit"] == "sequential":
        _store_each(branches)
    known = sum((p for _, p in branches), Decimal(0))
    frame = combine(branches, o["duplicates"]) if branches else nothing(catalog.spark, query, schema)
    return Answer(frame, Stats(reps=len(reps), source_queries=len(branches)), branches, 1 - known, members)


def set_operation(kind: str, parts: list[Query], schema: TargetSchema, mappings: list[Mapping], catalog: Catalog) -> Answer:
    """UNION, INTERSECT or EXCEPT of queries inside each mapping: mappings are grouped on all of their attributes."""
    from ..plans.rewrite import partition, represent, signature_of

    keys = [signature_of(q, schema) for q in parts]
    reps = represent(partition(mappings, lambda m: tuple(x for key in keys for x in (*key(m), ";"))))
    branches = []
    for rep in reps:
        frames = [run_source(sq, catalog) for q in parts if not (sq := rewrite(q, schema, rep.mapping)).open]
        if len(frames) < len(parts):
            continue
        step = {"union": lambda a, b: a.unionByName(b).distinct(), "intersect": DataFrame.intersect, "except": DataFrame.subtract}[kind]
        branches.append((reduce(step, frames), rep.probability))
    return Answer(combine(branches), Stats(reps=len(reps)), branches)
