"""Each stage of the pipeline against brute force on a small table."""

from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from polymap.llm import decontaminate, langid, mixing, sharding, simhash
from polymap.llm.common import durable, table

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = table(spark, SF, "documents"), []
    for name, stage in corpus_pipeline.STAGES:
        after = durable(stage(spark, docs, SF))
        out.append((name, docs, after))
        docs = after
    return {name: (before, after) for name, before, after in out}


def shingles(t):
    w = "".join(c.lower() if c.isascii() else c for c in t or "").split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def ids(df):
    return Counter(r["doc_id"] for r in df.select("doc_id").collect())


def test_language_stage_keeps_what_is_known(stages):
    before, after = stages["language_id"]
    found = langid.identify(before, langid.fit(before)).where("lang_pred <> 'und' and score >= 0.4")
    assert ids(found) == ids(after) and before.columns == after.columns


def test_near_dedup_stage_against_all_pairs(stages):
    before, after = stages["near_dedup"]
    rows = before.select("doc_id", "text").collect()
    sets, label = {r["doc_id"]: shingles(r["text"]) for r in rows}, {r["doc_id"]: r["doc_id"] for r in rows}
    for a in sorted(sets):
        for b in sorted(sets):
            if a < b and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]) and label[a] != label[b]:
                low, high = sorted((label[a], label[b]))
                label = {k: low if v == high else v for k, v in label.items()}
    assert set(ids(after)) == {k for k, v in label.items() if k == v} and before.columns == after.columns


def test_decontamination_stage_against_alignment_of_all_pairs(stages, spark):
    before, after = stages["decontamination"]
    model = decontaminate.prepare(before, table(spark, SF, "benchmark"))
    gone = set()
    for r in before.select("doc_id", "text").collect():
        x, _ = model.numbered(pa.array([r["text"]]))
        if any(decontaminate.smith_waterman(item, x)[0] >= 0.5 * len(item) for item in model.items):
            gone.add(r["doc_id"])
    assert set(ids(before)) - set(ids(after)) == gone and before.columns == after.columns


def test_mixing_stage_fills_the_targets(stages):
    before, after = stages["mixing"]
    assert before.columns == after.columns
    aims = {r["source"]: r for r in mixing.targets(before.groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("source_size")), 1.5, 2.0).collect()}
    sizes = before.select("source", mixing.word_count(F.col("text")).alias("n")).groupBy("source").agg(F.max("n").alias("most")).collect()
    taken = {r["source"]: r["n"] for r in after.groupBy("source").agg(F.sum(mixing.word_count(F.col("text"))).alias("n")).collect()}
    for r in sizes:
        assert -1 <= taken.get(r["source"], 0) - aims[r["source"]]["target"] <= r["most"]
    assert max(ids(after).values()) <= 2 and set(ids(after)) <= set(ids(before))


def test_sharding_stage_is_even_and_gapless(stages):
    before, after = stages["sharding"]
    assert ids(before) == ids(after)
    rows = after.collect()
    assert Counter((r["doc_id"], r["size"]) for r in rows) == Counter((r["doc_id"], len((r["text"] or "").encode()) + 8) for r in before.collect())
    by_shard = {}
    for r in rows:
        by_shard.setdefault(r["shard"], []).append(r)
    assert all(sorted(r["slot"] for r in part) == list(range(len(part))) for part in by_shard.values())
    loads, largest = [sum(r["size"] for r in part) for part in by_shard.values()], max(r["size"] for r in rows)
    assert len(by_shard) == 24 and max(loads) - min(loads) <= largest


def test_stages_take_nulls_and_empty_tables(spark):
    rows = [(1, None, None, None, None), (None, "some words are here in this text", "en", None, 3), (2, "", "en", "s", 0)]
    kind = "doc_id long, text string, lang string, source string, n_chars long"
    for data in (rows, []):
        docs = spark.createDataFrame(data, kind)
        for _, stage in corpus_pipeline.STAGES:
            assert stage(spark, docs, SF).count() <= 2 * max(1, len(data))


def test_near_dedup_of_fingerprints_keeps_the_smallest(spark):
    docs = table(spark, SF, "documents")
    found = simhash.near_duplicates(docs, shingle=5).collect()
    want = {r["doc_id"] for r in found if r["component_id"] == r["doc_id"]}
    assert set(ids(simhash.keep_one(docs))) == want


@pytest.mark.parametrize("parts, chain", [(3, 2), (5, 3)])
def test_any_key_width_finds_all_links(spark, parts, chain):
    draw = np.random.default_rng(1)
    base = draw.integers(0, 1 << 63, 60, dtype=np.uint64)
    prints = {int(x) for x in base}
    for x in base:
        for n in (1, 2, 3, 4, 4, 5):
            flips = draw.choice(64, n, replace=False)
            prints.add(int(x) ^ sum(1 << int(b) for b in flips))
    prints = sorted(prints)
    nodes = spark.createDataFrame([(simhash._signed(x),) for x in prints], "fp long")
    labels = {r["node"] % 2**64: r["label"] for r in simhash.components(simhash.edges_of(nodes, 4, parts, chain)).collect()}
    group = {x: x for x in prints}
    for i, a in enumerate(prints):
        for b in prints[:i]:
            if (a ^ b).bit_count() <= 4 and group[a] != group[b]:
                old, into = group[a], group[b]
                group = {k: into if v == old else v for k, v in group.items()}
    ours = {}
    for x in prints:
        ours.setdefault(labels.get(x, ("alone", x)), set()).add(x)
    theirs = {}
    for x in prints:
        theirs.setdefault(group[x], set()).add(x)
    assert sorted(map(sorted, ours.values())) == sorted(map(sorted, theirs.values()))


def test_a_map_of_slots_can_be_versioned(spark, tmp_path):
    sizes = sharding.slot_sizes(sharding.records(table(spark, SF, "documents"), 256), 256)
    sharding.save_map(sharding.deal(sizes, 24), str(tmp_path / "m"))
    assert sharding.load_map(spark, str(tmp_path / "m"), 1).count() == 256
