"""A training-data pipeline: each stage takes (spark, docs, sf_dir) and returns what it keeps of docs.

Language ID drops documents of no known language; near-dedup keeps one document of each group
that a similarity of 0.8 or more links (five-word shingles, exact Jaccard); decontamination drops documents that hold benchmark passages; mixing
repeats and cuts the sources to their target weights; sharding gives each record its shard and place.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from polymap.llm import decontaminate, langid, mixing, neardup, sharding
from polymap.llm.common import durable, table


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return langid.confident(docs, langid.fit(docs))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return neardup.keep_one(docs, shingle=5, least=0.8)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, decontaminate.prepare(docs, table(spark, sf_dir, "benchmark")))


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.take(docs)


def shard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sharding.shard_by_bytes(docs, shards=24, slots=4096, keep=("doc_id", "source"))


STAGES = [("language_id", language_id), ("near_dedup", near_dedup), ("decontamination", decontamination), ("mixing", mixing_sources), ("sharding", shard)]

#: Language models, min-hashes and alignment have no SQL form; the stages are tested against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in order, each on the stored result of the one before."""
    docs = table(spark, sf_dir, "documents")
    for at, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if at < len(STAGES) - 1:
            docs = durable(docs)
    return docs
