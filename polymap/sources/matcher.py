"""Candidate correspondences from names, types and values; input of the k-best ranking.

Names are scored pair by pair within a family of types (numbers, text, times), on metadata alone: the pairs
are bounded by the widths of the schemas. Values are compared by mergeable sketches, one aggregate for each
relation, so no values are joined.

Defined cases: an attribute without partner candidates of at least `least` has none; names of no letters or
digits have no words and score by their edit distance only; an empty relation overlaps with nothing (0).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .catalog import Catalog
from .model import TargetSchema

# Words of target names and what sources call them.
SYNONYMS = {"client": "cust", "customer": "cust", "num": "key", "no": "key", "item": "part", "label": "name", "make": "brand", "amount": "totalprice", "placed": "order", "orders": "order", "unit": "retail", "rebate": "discount", "levy": "tax", "state": "status", "vendor": "supp", "supplier": "supp", "credit": "acctbal", "area": "nation", "zone": "region", "on": "date"}
WEIGHTS = (0.5, 0.3, 0.2)  # of shared words, shared trigrams, edit distance


def family(kind: str | T.DataType) -> str:
    name = kind if isinstance(kind, str) else kind.simpleString()
    if name.startswith(("tinyint", "smallint", "int", "bigint", "float", "double", "decimal")):
        return "number"
    return "time" if name.startswith(("timestamp", "date")) else name


def source_attributes(catalog: Catalog, relations: tuple[str, ...]) -> list[tuple[str, str]]:
    """(relation.column, family of type) of the relations; the schemas are read, no data."""
    return [(f"{r}.{f.name}", family(f.dataType)) for r in relations for f in catalog.frame(r).schema]


def target_attributes(schema: TargetSchema) -> list[tuple[str, str]]:
    return [(a, family(schema.type_of(a))) for a in schema.candidates]


def _words(name: Column, synonyms: dict[str, str]) -> Column:
    """Distinct words of an attribute's column name, by canonical form; a one-letter prefix is left out."""
    bare = F.regexp_replace(F.element_at(F.split(name, r"\."), -1), r"^[a-z]_", "")
    parts = F.filter(F.split(F.lower(bare), "[^a-z0-9]+"), lambda w: w != "")
    if synonyms:
        table = F.create_map(*(F.lit(x) for pair in synonyms.items() for x in pair))
        parts = F.transform(parts, lambda w: F.coalesce(F.try_element_at(table, w), w))
    return F.array_distinct(parts)


def _trigrams(text: Column) -> Column:
    padded = F.concat(F.lit("  "), text, F.lit(" "))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.char_length(padded) - 2), lambda i: F.substring(padded, i, F.lit(3))))


def score_pairs(spark: SparkSession, sources: list[tuple[str, str]], targets: list[tuple[str, str]], synonyms: dict[str, str] = SYNONYMS, least: float = 0.3) -> DataFrame:
    """(target, source, score) of the pairs of one type family that score `least` or more."""
    s = spark.createDataFrame(sources, "source string, family string").withColumn("sw", _words(F.col("source"), synonyms))
    t = spark.createDataFrame(targets, "target string, family string").withColumn("tw", _words(F.col("target"), synonyms))
    s, t = (d.withColumn(c + "n", F.concat_ws("", c)) for d, c in ((s, "sw"), (t, "tw")))
    pair = t.join(s, "family")
    both = F.array_size(F.array_intersect("sw", "tw"))
    words = F.coalesce(both / F.nullif(F.array_size("sw") + F.array_size("tw") - both, F.lit(0)), F.lit(0.0))
    sg, tg = _trigrams(F.col("swn")), _trigrams(F.col("twn"))
    grams = 2.0 * F.array_size(F.array_intersect(sg, tg)) / (F.array_size(sg) + F.array_size(tg))
    edits = F.lit(1.0) - F.levenshtein("swn", "twn") / F.greatest(F.char_length("swn"), F.char_length("twn"), F.lit(1))
    score = F.round(WEIGHTS[0] * words + WEIGHTS[1] * grams + WEIGHTS[2] * edits, 6)
    return pair.select("target", "source", score.alias("score")).where(F.col("score") >= least)


def matched(schema: TargetSchema, pairs: DataFrame) -> TargetSchema:
    """The schema with the candidates of scored pairs (metadata, collected), in hundredths, best first."""
    found: dict[str, list[tuple[str, int]]] = {a: [] for a in schema.candidates}
    for r in pairs.orderBy("target", F.desc("score"), "source").collect():
        found[r["target"]].append((r["source"], round(100 * r["score"])))
    return TargetSchema(schema.name, {a: tuple(x) for a, x in found.items()})


def _sketches(catalog: Catalog, relation: str, columns: list[str], precision: int) -> DataFrame:
    aggregates = [F.hll_sketch_agg(F.col(c).cast("string"), precision).alias(c) for c in columns]
    one = catalog.frame(relation).agg(*aggregates)
    return one.select(F.inline(F.array(*(F.struct(F.lit(f"{relation}.{c}").alias("attribute"), F.col(c).alias("sketch")) for c in columns))))


def value_overlap(catalog: Catalog, pairs: list[tuple[str, str]], precision: int = 12) -> DataFrame:
    """(a, b, overlap) of pairs of source attributes: estimated common values over all different values.

    Each relation is read once for all of its attributes; a sketch has a fixed size whatever the data.
    """
    by_relation: dict[str, set[str]] = {}
    for attribute in {x for p in pairs for x in p}:
        relation, column = attribute.split(".")
        by_relation.setdefault(relation, set()).add(column)
    sketches = reduce(DataFrame.unionByName, (_sketches(catalog, r, sorted(c), precision) for r, c in sorted(by_relation.items())))
    left, right = (sketches.select(F.col("attribute").alias(k), F.col("sketch").alias(f"sketch_{k}")) for k in "ab")
    wanted = catalog.spark.createDataFrame(pairs, "a string, b string")
    n = {k: F.hll_sketch_estimate(f"sketch_{k}") for k in "ab"}
    union = F.hll_sketch_estimate(F.hll_union("sketch_a", "sketch_b"))
    common = F.greatest(F.lit(0), n["a"] + n["b"] - union)
    return wanted.join(left, "a").join(right, "b").select("a", "b", F.coalesce(common / F.nullif(union, F.lit(0)), F.lit(0.0)).alias("overlap"))
