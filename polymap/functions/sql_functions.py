"""Functions for SQL: best_mappings (a table function), and mass, overlap and entropy (expressions, no Python on rows).

best_mappings(scores, h): scores is JSON of target attribute -> [[source attribute, score in hundredths], ...];
gives (mapping_id, probability, source, target), a row for each correspondence; none for null or empty scores.
"""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..sources.model import TargetSchema, best_mappings


@udtf(returnType="mapping_id int, probability string, source string, target string")
class BestMappings:
    def eval(self, scores: str, h: int):
        if not scores:
            return
        candidates = {target: tuple((source, int(score)) for source, score in options) for target, options in json.loads(scores).items()}
        for m in best_mappings(TargetSchema("sql", candidates), h) if candidates else ():
            for source, target in m.pairs():
                yield m.id, str(m.probability), source, target


#: name, arguments, type, body
EXPRESSIONS = (
    ("mass", "mask BIGINT, masses ARRAY<DECIMAL(20,10)>", "DECIMAL(20,10)", "CAST(aggregate(transform(masses, (p, k) -> if(getbit(mask, k) = 1, p, CAST(0 AS DECIMAL(20,10)))), CAST(0 AS DECIMAL(30,10)), (s, p) -> CAST(s + p AS DECIMAL(30,10))) AS DECIMAL(20,10))"),
    ("overlap", "a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "size(array_intersect(a, b)) / size(array_union(a, b))"),
    ("entropy", "counts ARRAY<BIGINT>", "DOUBLE", "-aggregate(transform(filter(counts, n -> n > 0), n -> n / aggregate(counts, 0L, (s, x) -> s + x)), 0D, (s, f) -> s + f * log2(f))"),
)


def register(spark: SparkSession) -> None:
    spark.udtf.register("best_mappings", BestMappings)
    for name, arguments, kind, body in EXPRESSIONS:
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
