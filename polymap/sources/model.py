"""Mapping sets: mutually exclusive one-to-one partial matchings of target to source attributes.

Attributes are written relation.column on both sides. Probabilities are decimals that sum to exactly 1.
"""

from __future__ import annotations

import heapq
import json
from collections import defaultdict
from dataclasses import dataclass, field
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCALE = Decimal("0.0000000001")
NO_PARTNER = "∅"


@dataclass(frozen=True)
class Mapping:
    id: int
    probability: Decimal
    partner: dict[str, str] = field(hash=False)  # target attribute -> source attribute

    def pairs(self) -> list[tuple[str, str]]:
        return sorted((s, t) for t, s in self.partner.items())


@dataclass(frozen=True)
class TargetSchema:
    """Target relations with their attributes and types, and the candidates of each attribute."""

    name: str
    candidates: dict[str, tuple[tuple[str, int], ...]]  # attribute -> ((source attribute, score in hundredths), ...)

    def attributes(self, relation: str) -> list[str]:
        return [a for a in self.candidates if a.split(".")[0] == relation]

    @staticmethod
    def type_of(attribute: str) -> str:
        column = attribute.split(".")[1]
        if column in ("area_no", "zone_no", "grade"):
            return "int"
        if column.endswith(("_no", "_num")) or column in ("id", "size"):
            return "bigint"
        if column in ("amount", "credit", "quantity", "unit_price", "price", "rebate", "levy"):
            return "double"
        return "timestamp" if column in ("placed_on", "sent_on") else "string"


def normalise(scored: list[tuple[int, dict[str, str]]]) -> list[Mapping]:
    """Scores to probabilities; the last mapping takes what rounding leaves."""
    total = sum(s for s, _ in scored)
    shares = [(Decimal(s) / Decimal(total)).quantize(SCALE) for s, _ in scored]
    if shares:
        shares[-1] += 1 - sum(shares)
    return [Mapping(i + 1, p, m) for i, (p, (_, m)) in enumerate(zip(shares, scored, strict=True))]


def check(mappings: list[Mapping]) -> None:
    """Raise unless there is a mapping, each is one-to-one, and the probabilities sum to 1."""
    if not mappings:
        raise ValueError("no mappings")
    for m in mappings:
        if len(set(m.partner.values())) < len(m.partner):
            raise ValueError(f"mapping {m.id} gives two target attributes the same partner")
        if m.probability <= 0:
            raise ValueError(f"mapping {m.id} has no probability")
    if sum(m.probability for m in mappings) != 1:
        raise ValueError("the probabilities do not sum to 1")


def _component_matchings(targets: list[str], candidates: dict) -> list[tuple[int, tuple]]:
    """All one-to-one partial matchings of a few connected attributes, best first."""
    found = [(0, ())]
    for t in targets:
        found = [x for score, pairs in found for x in [(score, pairs), *((score + s, (*pairs, (a, t))) for a, s in candidates[t] if all(a != p[0] for p in pairs))]]
    return sorted(((s, tuple(sorted(p))) for s, p in found), key=lambda x: (-x[0], x[1]))


def best_mappings(schema: TargetSchema, h: int) -> list[Mapping]:
    """The h best one-to-one partial matchings by the sum of scores; ties by the sorted list of pairs.

    Attributes that compete for no common source attribute are independent, so each connected component is
    ranked by itself and the rankings are merged lazily. Everything at the score of rank h is generated
    before ties are broken.
    """
    at = {t: t for t in schema.candidates}

    def root(t: str) -> str:
        while at[t] != t:
            t = at[t]
        return t

    owner: dict[str, str] = {}
    for t, options in schema.candidates.items():
        for a, _ in options:
            if a in owner:
                at[root(t)] = root(owner[a])
            owner.setdefault(a, t)
    groups: dict[str, list[str]] = defaultdict(list)
    for t in schema.candidates:
        groups[root(t)].append(t)
    ranked = [_component_matchings(g, schema.candidates) for g in groups.values()]
    # Each vector of ranks is made once: from a vector, only the component last raised and those after it rise.
    start = (0,) * len(ranked)
    heap = [(-sum(r[0][0] for r in ranked), start, 0)]
    out: list[tuple[int, dict[str, str]]] = []
    worst = None
    while heap:
        minus, ranks, last = heapq.heappop(heap)
        if worst is not None and -minus < worst:
            break
        out.append((-minus, {t: s for r, k in zip(ranked, ranks, strict=True) for s, t in r[k][1]}))
        if len(out) == h:
            worst = -minus
        for c in range(last, len(ranked)):
            k = ranks[c] + 1
            if k < len(ranked[c]):
                heapq.heappush(heap, (minus + ranked[c][k - 1][0] - ranked[c][k][0], (*ranks[:c], k, *ranks[c + 1 :]), c))
    out.sort(key=lambda x: (-x[0], sorted((s, t) for t, s in x[1].items())))
    return normalise(out[:h])


def pairs_frame(spark: SparkSession, mappings: list[Mapping]) -> DataFrame:
    """The long form: mapping_id, probability, source, target; as many rows as correspondences."""
    rows = [(m.id, m.probability, s, t) for m in mappings for s, t in m.pairs()]
    return spark.createDataFrame(rows, "mapping_id int, probability decimal(20,10), source string, target string")


def save(spark: SparkSession, mappings: list[Mapping], path: str, form: str = "parquet") -> None:
    pairs_frame(spark, mappings).coalesce(1).write.mode("overwrite").format(form).save(path)


def load(spark: SparkSession, path: str, form: str = "parquet") -> list[Mapping]:
    """A mapping set from the long form, in any file format that Spark reads with a schema."""
    schema = "mapping_id int, probability decimal(20,10), source string, target string"
    return from_frame(spark.read.format(form).schema(schema).load(path))


def from_frame(frame: DataFrame) -> list[Mapping]:
    """Collect a mapping set: metadata, whose size does not depend on the data."""
    found: dict[int, tuple[Decimal, dict[str, str]]] = {}
    for r in frame.orderBy("mapping_id", "target").collect():
        found.setdefault(r["mapping_id"], (r["probability"], {}))[1][r["target"]] = r["source"]
    out = [Mapping(i, p, m) for i, (p, m) in found.items()]
    check(out)
    return out


def from_json(text: str) -> list[Mapping]:
    """An expert's set: [{"id": 1, "probability": "0.3", "partner": {"Person.addr": "customer.oaddr"}}, ...]."""
    out = [Mapping(x["id"], Decimal(str(x["probability"])), dict(x["partner"])) for x in json.loads(text)]
    check(out)
    return out


def validity(pairs: DataFrame) -> DataFrame:
    """Rows that break one-to-one-ness in a stored set: (mapping_id, side, attribute, n)."""
    sides = [pairs.groupBy("mapping_id", F.lit(side).alias("side"), F.col(side).alias("attribute")).agg(F.count("*").alias("n")) for side in ("source", "target")]
    return sides[0].unionByName(sides[1]).where(F.col("n") > 1)
