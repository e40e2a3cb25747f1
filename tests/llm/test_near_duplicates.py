"""The pipeline's near-dedup against brute force over all pairs."""

import random

import corpus_pipeline

from polymap.llm import neardup
from polymap.llm.simhash import components

SCHEMA = "doc_id long, text string"


def sets_of(t, k=5):
    w = (t or "").encode().lower().split()
    return {tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} if w else set()


def brute(rows, least=0.8):
    """The rows kept, and the pairs of different documents at `least` or more."""
    sets = [sets_of(t) for _, t in rows]
    label = list(range(len(rows)))
    linked = []
    for i, x in enumerate(sets):
        for j in range(i):
            y = sets[j]
            both = len(x & y)
            if both >= least * (len(x) + len(y) - both):
                linked.append((j, i))
                a, b = label[i], label[j]
                label = [b if v == a else v for v in label]
    first = {}
    for (d, _), v in zip(rows, label, strict=True):
        first[v] = min(first.get(v, d), d)
    return sorted(d for (d, _), v in zip(rows, label, strict=True) if d == first[v]), linked


def test_near_dedup_links_at_similarity_of_0_8(spark):
    draw = random.Random(3)
    words = [f"w{i}" for i in range(3000)]
    rows = [(1, None), (2, ""), (3, " \n"), (4, "two words"), (5, "Two  words"), (6, "two words more")]
    for base in range(100, 160):
        text = [draw.choice(words) for _ in range(300)]
        rows.append((10 * base, " ".join(text)))
        for copy in range(1, 4):  # one edit breaks up to five shingles on each side
            edited = list(text)
            for at in draw.sample(range(300), draw.choice([1, 3, 5, 6, 7, 8, 9])):
                edited[at] = "new" + str(draw.random())
            rows.append((10 * base + copy, " ".join(edited)))
    chain = [draw.choice(words) for _ in range(400)]
    for step in range(12):  # each is like the next only
        rows.append((9000 + step, " ".join(chain[18 * step : 18 * step + 200])))
    want, linked = brute(rows)
    assert len(linked) > 100
    got = sorted(r["doc_id"] for r in corpus_pipeline.near_dedup(spark, spark.createDataFrame(rows, SCHEMA).repartition(3), "").collect())
    assert got == want
    assert corpus_pipeline.near_dedup(spark, spark.createDataFrame([], SCHEMA), "").count() == 0


def test_a_key_in_several_blocks_loses_no_link(spark):
    draw = random.Random(5)
    words = [f"w{i}" for i in range(500)]
    rows = []
    for group in range(8):  # 12 copies each, of one key: none is like those of another group
        text = [draw.choice(words) for _ in range(120)]
        for _ in range(12):
            edited = list(text)
            for at in draw.sample(range(120), draw.choice([0, 1, 2, 3])):
                edited[at] = "new" + str(draw.random())
            rows.append((len(rows), " ".join(edited)))
    _, linked = brute(rows)
    held = spark.createDataFrame([(7, i, i, len(t)) for i, t in rows], "key long, node long, label long, bytes int")
    texts = spark.createDataFrame(rows, "node long, text string")
    want = {r["node"]: r["label"] for r in components(spark.createDataFrame(linked, "a long, b long")).collect()}
    for most, size in ((1000, 1 << 20), (10, 1 << 20), (1000, 9000)):
        blocks = neardup.in_blocks(held, most, size)
        biggest = blocks.groupBy("key", "one", "two").count().agg({"count": "max"}).first()[0]
        assert biggest == 96 if most == 1000 and size > 9000 else biggest < 96
        found = neardup.across(held, texts, 5, 0.8, most, size)
        assert {(r["a"], r["b"]) for r in found.collect()} <= {tuple(sorted(p)) for p in linked}
        assert {r["node"]: r["label"] for r in components(found).collect()} == want


def test_links_added_to_components(spark):
    labels = spark.createDataFrame([(1, 1), (2, 1), (5, 5), (6, 5), (8, 8), (9, 8)], "node long, label long")
    more = spark.createDataFrame([(2, 6), (6, 2), (3, 4), (9, 10), (8, 9)], "a long, b long")
    got = {r["node"]: r["label"] for r in neardup.lifted(labels, more).collect()}
    assert got == {1: 1, 2: 1, 5: 1, 6: 1, 8: 8, 9: 8, 10: 8, 3: 3, 4: 3}


def test_the_ring_gives_candidates_of_its_own(spark):
    nodes = spark.createDataFrame([(1, 0x0F0F), (2, 0x0F0F), (3, 0x0F0F ^ 0b11110000), (4, -1), (5, 0x7FFFFFFF)], "node long, fp long")
    assert sorted(map(tuple, neardup.ringed(nodes).collect())) == [(1, 2), (1, 3)]
    words = [f"w{k}" for k in range(400)]
    docs = spark.createDataFrame([(1, " ".join(words)), (2, " ".join([*words, "end"])), (3, "some other text of six words")], "doc_id long, text string")
    assert sorted(r["doc_id"] for r in neardup.keep_one(docs).collect()) == [1, 3]
