"""The queries of the training-data operators, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, langid, licences, linededup, mixing, passage_classes, quality, repetition, sharding, simhash
from .common import held_out, table


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = langid.identify(docs, langid.fit(docs))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")


def op2_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return decontaminate.contaminated(docs, decontaminate.prepare(docs, table(spark, sf_dir, "benchmark")))


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shard_by_bytes(table(spark, sf_dir, "documents"), shards=24)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "virtual_slot")


def op4_repetition_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repetition.repetition_rules(table(spark, sf_dir, "documents"))


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"), shingle=4, bits=4)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The class of each document under shared passages; the passages themselves are fuzzy_passages()'."""
    return passage_classes.passage_classes(table(spark, sf_dir, "documents"))


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = quality.scored(docs, quality.fit(docs, table(spark, sf_dir, "labels")))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = linededup.dedup_lines(table(spark, sf_dir, "documents"), least_chars=40, least_docs=5)
    words = F.transform("bitmap", lambda w: F.concat(w["word"].cast("string"), F.lit(":"), F.lower(F.lpad(F.hex(w["keep"]), 16, "0"))))
    return found.select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"), F.array_join(words, ",").alias("keep_bitmap"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents"))


def _pages(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, Column]:
    """Web pages with a line for each tag, and the host and path of the address as path."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", F.regexp_replace("html", "<[^>]*>", "\n").alias("text"))
    return pages, F.regexp_extract("url", r"^[a-z]+://([^?#]*)", 1)


def op10_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents and web pages in one scan. Documents have no path and inherit nothing; pages inherit from the directories of their address."""
    docs = table(spark, sf_dir, "documents")
    pages, path = _pages(spark, sf_dir)
    doc_id, page_id = docs.schema["doc_id"].dataType, pages.schema["page_id"].dataType
    both = docs.select(F.struct("doc_id", F.lit(None).cast(page_id).alias("page_id")).alias("id"), F.lit(None).cast("string").alias("path"), "text")
    both = both.unionByName(pages.select(F.struct(F.lit(None).cast(doc_id).alias("doc_id"), "page_id").alias("id"), path.alias("path"), "text"))
    found = licences.scan(both, F.col("path"), id_column="id")
    return found.select("id.doc_id", *(c for c in found.columns if c != "id"), "id.page_id")


def licence_scan_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Web pages alone."""
    pages, path = _pages(spark, sf_dir)
    return licences.scan(pages, path, id_column="page_id")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_language_id, op2_decontamination, op3_sharding, op4_repetition_rules, op5_simhash, op6_substring_dedup, op7_quality_classifier, op8_line_dedup, op9_mixing, op10_licence_scan, licence_scan_pages, pipeline)}

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_SPACE = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"

LINE_DEDUP_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS rn, doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT rn, doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS pos FROM d),
k AS (SELECT *, translate(trim(line, {_SPACE}), '{_UPPER}', '{_LOWER}') AS key FROM l),
f AS (SELECT key, max(doc_id) AS last FROM k WHERE length(key) >= 40 AND doc_id IS NOT NULL GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
m AS (SELECT k.*, coalesce(f.last IS NOT NULL AND k.doc_id <> f.last, false) AS g FROM k LEFT JOIN f USING (key)),
w AS (SELECT rn, pos // 64 AS word, sum(CAST(1 AS HUGEINT) << (pos % 64)) FILTER (g) AS lost FROM m GROUP BY ALL HAVING lost IS NOT NULL),
b AS (SELECT rn, string_agg(word || ':' || lpad(lower(to_hex(CAST(18446744073709551615 - lost AS UBIGINT))), 16, '0'), ',' ORDER BY word) AS keep_bitmap FROM w GROUP BY rn),
r AS (SELECT rn, any_value(doc_id) AS doc_id, count(*) AS n_lines, count(*) FILTER (g) AS n_dropped,
             sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT g), '')) AS kept_sha256 FROM m GROUP BY rn)
SELECT doc_id, n_lines, n_dropped, kept_sha256, keep_bitmap FROM r LEFT JOIN b USING (rn)"""

MIXING_SQL = """
WITH d AS (SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) AS BIGINT) AS size,
                  md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|' || coalesce(md5(text), '') || '|' || CAST(row_number() OVER (PARTITION BY doc_id, source, text) - 1 AS VARCHAR)) AS key FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CAST(CASE (row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS DOUBLE) AS w, 2.0::DOUBLE * source_size AS lim FROM s),
v AS (SELECT *, (1.5::DOUBLE * sum(source_size) OVER () - coalesce(sum(lim) OVER r, 0.0)) / (sum(w) OVER () - coalesce(sum(w) OVER r, 0.0)) AS level
      FROM w WINDOW r AS (ORDER BY lim / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT source, source_size, coalesce(least(lim, w * (SELECT arg_min(level, lim / w) FROM v WHERE level * w <= lim)), lim) AS target FROM v),
e AS (SELECT *, CASE WHEN source_size > 0 THEN CAST(round(target) AS BIGINT) // source_size ELSE 0 END AS epochs FROM t),
p AS (SELECT d.doc_id, d.size, e.source_size, e.target, e.epochs, CAST(round(e.target) AS BIGINT) - e.epochs * e.source_size AS rest,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.doc_id NULLS FIRST, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
      FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source)
SELECT doc_id, size, source_size, target, CAST(epochs * size + greatest(0, least(size, rest - before)) AS BIGINT) AS taken FROM p"""

ORACLE_SQL = {"op8_line_dedup": LINE_DEDUP_SQL, "op9_mixing": MIXING_SQL}
