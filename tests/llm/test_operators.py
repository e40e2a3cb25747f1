"""Operators against brute force on small tables with nulls, empty and long texts, ties and repeated rows."""

import functools
import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from polymap.llm import chaining, decontaminate, langid, licence_texts, licences, linededup, mixing, quality, repetition, sharding, simhash
from polymap.llm.common import held_out

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score string, size string, key string"
WORDS = [f"w{i}" for i in range(400)]


def text(seed, n):
    return " ".join(WORDS[(seed * 7919 + i * i * 31 + i * seed) % 400] for i in range(n))


@pytest.fixture(scope="module")
def rows():
    base = text(1, 200)
    shared = "This very common line is surely longer than forty characters"
    out = [(i, text(i, 30 + i) + ("\n" + shared if i % 3 == 0 else ""), "en" if i % 2 else "de", f"s{i % 3}") for i in range(1, 40)]
    out += [(100, base, "en", "s0"), (101, base, "en", None), (102, base + " end", "en", "s0"), (103, None, None, None), (104, "", "en", "s1"), (105, " \n\t", "de", "s1"), (106, "x " * 3000, "en", "s2"), (1, text(1, 31), "en", "s1"), (107, "tiny", "en", "s2"), (108, "A\r\n" + shared.upper() + " \x0b\nB", "en", "s2")]
    return [(i, t, lang, s, None if t is None else len(t), "clash", "clash", "clash") for i, t, lang, s in out]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def test_simhash(docs, rows, empty):
    def fingerprint(t):
        w = words("".join(c.lower() if c.isascii() else c for c in t or ""))
        if not w:
            return 0
        shingles = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))]
        h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    prints = [(r[0], fingerprint(r[1])) for r in rows]
    label = {i: i for i, _ in prints}
    changed = True
    while changed:
        changed = False
        for i, a in prints:
            for j, b in prints:
                if (a ^ b).bit_count() <= 4 and label[i] != label[j]:
                    label[i] = label[j] = min(label[i], label[j])
                    changed = True
    got = simhash.near_duplicates(docs).collect()
    assert Counter((r["doc_id"], r["fp"] % 2**64, r["component_id"]) for r in got) == Counter((i, p, label[i]) for i, p in prints)
    assert simhash.near_duplicates(empty).count() == 0


def test_repetition(rows):
    got = list(zip(*repetition.judge(pa.array([r[1] for r in rows], pa.string())), strict=True))
    for r, g in zip(rows, got, strict=True):
        t, w = r[1] or "", words(r[1])
        windows = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        again = {j for i in range(len(w) - 7) if windows[tuple(w[i : i + 8])] > 1 for j in range(i, i + 8)}
        lines = [x for x in t.split("\n") if words(x)]
        assert tuple(map(int, g[:5])) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(again))
        assert bool(g[5]) == (len(w) < 20 or 100 * len(again) > 30 * len(w)) and not (g[5] and g[6])
        if len(w) < 300:
            repeats = [max((n for n in range(5, len(w) - i + 1) if any(w[i : i + n] == w[j : j + n] for j in range(len(w) - n + 1) if j != i)), default=0) for i in range(len(w))]
            share = len({j for i, n in enumerate(repeats) for j in range(i, i + n)}) / max(1, len(w))
            assert float(g[7]) == pytest.approx(share)
            assert bool(g[6]) == (not g[5] and share <= 0.4 and not (max(repeats, default=0) >= 16 and max(repeats) > 0.25 * len(w)))
            longest = max((n for n in range(5, len(w)) if any(c > 1 for c in Counter(tuple(w[i : i + n]) for i in range(len(w) - n + 1)).values())), default=0)
            assert int(g[8]) == longest


def test_repetition_columns(docs, rows, empty):
    assert repetition.repetition_rules(docs).count() == len(rows) and repetition.repetition_rules(empty).count() == 0


def test_line_dedup_of_a_long_text(spark):
    whole = "\n".join(f"this is line number {k}, which is long enough to count" for k in range(100_000))
    docs = spark.createDataFrame([(i, whole if i == 0 else whole[:5000]) for i in range(6)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in linededup.dedup_lines(docs).select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept")).collect()}
    short = whole[:5000].split("\n")
    assert got[0]["n_lines"] == 100_000 and got[0]["n_dropped"] == len(short) - (short[-1] not in whole.split("\n"))
    assert got[0]["kept"] == hashlib.sha256("\n".join(whole.split("\n")[got[0]["n_dropped"] :]).encode()).hexdigest()
    plan = linededup.frequent_keys(docs, 40, 5)._jdf.queryExecution().executedPlan().toString()
    assert "rangepartitioning(h1" in plan and re.search(r"Sort \[h1#\w+ .*version.*pos#", plan)


def test_line_dedup(docs, rows, empty):
    keys, by_key = {}, defaultdict(set)
    for i, t, *_ in rows:
        for line in (t or "").split("\n"):
            k = "".join(c.lower() if c.isascii() else c for c in line.strip(" \t\n\x0b\x0c\r"))
            keys[line] = k
            if len(k) >= 40:
                by_key[k].add(i)
    want = []
    for i, t, *_ in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if not (len(by_key[keys[x]]) >= 5 and max(by_key[keys[x]]) != i)]
        want.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    for small in (1 << 24, -1):
        out = linededup.dedup_lines(docs, most_bytes=small).collect()
        got = [(r["doc_id"], r["n_lines"], r["n_dropped"], hashlib.sha256(r["kept"].encode()).hexdigest()) for r in out]
        assert sorted(got) == sorted(want)
        for r in out:  # the bitmap tells the same
            gone = sum(64 - (w["keep"] & (1 << 64) - 1).bit_count() for w in r["bitmap"] or [])
            assert gone == r["n_dropped"] and (r["bitmap"] is None) == (gone == 0)
    assert linededup.dedup_lines(empty).count() == 0


def filled(sizes, share, most, weights):
    """Targets by weight, where what is above a limit is shared again until none is above."""
    names = sorted(sizes, key=lambda n: (n is None, n or ""))
    weight = {n: weights[k % len(weights)] for k, n in enumerate(names)}
    out, left, rest = {}, set(names), share * sum(sizes.values())
    while left:
        level = rest / sum(weight[n] for n in left)
        over = {n for n in left if level * weight[n] > most * sizes[n]}
        if not over:
            return out | {n: level * weight[n] for n in left}
        out |= {n: most * sizes[n] for n in over}
        left, rest = left - over, rest - sum(most * sizes[n] for n in over)
    return out


def test_mixing(docs, rows, empty):
    got = mixing.mix(docs).collect()
    assert Counter((r["doc_id"], r["size"]) for r in got) == Counter((r[0], len(words(r[1]))) for r in rows)
    sizes = Counter()
    for r in rows:
        sizes[r[3]] += len(words(r[1]))
    want = filled(sizes, 1.5, 2.0, (5, 2, 1))
    assert {(r["source_size"], round(r["target"], 6)) for r in got} == {(sizes[n], round(want[n], 6)) for n in sizes}
    by_target = defaultdict(int)
    for r in got:
        assert 0 <= r["taken"] <= 2 * r["size"]
        by_target[r["target"], r["source_size"]] += r["taken"]
    assert all(abs(t - x) <= 1 for (t, _), x in by_target.items())
    assert sorted(map(tuple, mixing.mix(docs).collect())) == sorted(map(tuple, got))
    assert mixing.mix(empty).count() == 0 and mixing.take(empty).count() == 0
    taken = mixing.take(docs)
    assert taken.columns == docs.columns
    times, words_of = Counter(r["doc_id"] for r in taken.collect()), Counter()
    for r in taken.collect():
        words_of[r["source"]] += len(words(r["text"]))
    assert max(times.values()) <= 4 and all(0 <= words_of[n] - want[n] <= 3001 or sizes[n] == 0 for n in sizes)


def test_targets_are_those_of_repeated_filling(spark):
    draw = random.Random(4)
    for n in (1, 2, 3, 7, 20):
        sizes = {f"s{k:02}": draw.choice([0, 1, 10, 1000, 50_000]) for k in range(n)} | {None: 30}
        found = {r["source"]: r["target"] for r in mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, source_size long"), 1.5, 2.0).collect()}
        assert found == pytest.approx(filled(sizes, 1.5, 2.0, (5, 2, 1)))


def test_repeated_rows_are_spread_over_slots_and_buckets(spark):
    many = spark.range(20_000).select(F.lit(7).cast("long").alias("doc_id"), F.lit("the same words again").alias("text"), F.lit("s").alias("source"))
    others = spark.range(20_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("text of "), F.col("id").cast("string")).alias("text"), F.lit("s").alias("source"))
    docs = many.unionByName(others).repartition(5)
    placed = sharding.shard_by_bytes(docs, shards=24, slots=4096).groupBy("shard").agg(F.sum("size").alias("bytes"), F.count("*").alias("n"), F.max("slot").alias("top"), F.countDistinct("slot").alias("slots")).collect()
    mean = sum(r["bytes"] for r in placed) / 24
    assert len(placed) == 24 and all(abs(r["bytes"] - mean) < 0.01 * mean for r in placed)
    assert all(r["top"] + 1 == r["n"] == r["slots"] for r in placed)
    hot = sharding.records(docs, 4096).where("doc_id = 7 and size = 28").groupBy("virtual_slot").count().agg(F.max("count")).first()[0]
    assert hot < 30
    mixed = mixing._bucketed(mixing._keyed(docs)).where("doc_id = 7 and size = 4").groupBy("bucket").count().agg(F.max("count")).first()[0]
    assert mixed < 30
    assert mixing.mix(docs).agg(F.sum("taken")).first()[0] == round(1.5 * (4 * 20_000 + 3 * 20_000))
    assert simhash.near_duplicates(docs).where("doc_id = 7").agg(F.countDistinct("fp")).first()[0] == 2


def test_sharding(docs, rows, empty, tmp_path):
    got = sharding.shard_by_bytes(docs, shards=4, slots=64).collect()
    want = Counter((r[0], len((r[1] or "").encode()) + 8, None if r[1] is None else zlib.crc32(r[1].encode())) for r in rows)
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in got) == want
    for s in range(4):
        assert sorted(r["slot"] for r in got if r["shard"] == s) == list(range(sum(r["shard"] == s for r in got)))
    assert sharding.shard_by_bytes(empty).count() == 0
    sizes = sharding.slot_sizes(sharding.records(docs, 64), 64)
    loads, by_shard = {r["v"]: r["bytes"] for r in sizes.collect()}, Counter()
    for v in sorted(loads, key=lambda v: (-loads[v], v)):  # largest first, to the least full
        by_shard[min(range(4), key=lambda k: (by_shard[k], k))] += loads[v]
    assert Counter({k: sum(r["size"] for r in got if r["shard"] == k) for k in range(4)}) == by_shard
    first = sharding.deal(sizes, 4)
    grown = {r["v"]: r["shard"] for r in sharding.grow(first, 4).collect()}
    assert all(grown[r["v"]] in (r["shard"], 4) for r in first.collect()) and 4 in grown.values()
    sharding.save_map(first, str(tmp_path / "map"))
    sharding.save_map(sharding.grow(first, 4), str(tmp_path / "map"))
    assert sharding.load_map(docs.sparkSession, str(tmp_path / "map")).count() == 64
    assert sharding.rebalance(first, sizes, 4).count() == 64


def test_language_id(docs, empty):
    model = langid.fit(docs)
    got = {r["doc_id"]: r for r in langid.identify(docs, model).collect()}
    assert got[103]["lang_pred"] == got[104]["lang_pred"] == got[105]["lang_pred"] == "und"
    assert all(0 <= r["score"] <= 1 for r in got.values())
    assert langid.identify(docs, model).count() == docs.count()  # repeated rows too
    assert langid.identify(empty, langid.fit(empty)).count() == 0
    kept = langid.confident(docs, model)
    assert kept.columns == docs.columns and not {103, 104, 105} & {r["doc_id"] for r in kept.collect()}


def test_forward_sums_all_segmentations():
    pieces = ["▁", "a", "b", "ab", "▁a", "ba"]
    lattice = langid.Lattice(pieces)
    p = dict(zip(pieces, (0.3, 0.2, 0.1, 0.15, 0.05, 0.2), strict=True))
    table = langid._with_specials(pa.array(list(p.values())).to_numpy()[:, None])

    @functools.cache
    def total(w):
        return 1.0 if not w else sum(p[w[:n]] * total(w[n:]) for n in range(1, len(w) + 1) if w[:n] in p)

    for word in ("▁ab", "▁abab", "▁" + "ab" * 20):
        (_, n, ids), = lattice.of([word])
        assert langid.forward(ids, n, table)[0, 0] == pytest.approx(math.log(total(word)), rel=1e-9)


def test_long_runs_are_summed_whole():
    import numpy as np

    pieces = ["▁", "a", "b", "ab", "▁a", "ba", "abababababa", "babababababab"]
    lattice, chance = langid.Lattice(pieces), np.random.default_rng(0).dirichlet(np.ones(8), 2).T
    table, draw = langid._with_specials(chance), random.Random(0)

    def direct(word, k):
        total = [0.0]  # logarithms
        for j in range(1, len(word) + 1):
            terms = [total[j - n] + math.log(chance[pieces.index(word[j - n : j]), k]) for n in range(1, min(j, 13) + 1) if word[j - n : j] in pieces]
            terms += [total[j - 1] + math.log(langid.UNKNOWN)] if word[j - 1] not in pieces else []
            total.append(max(terms) + math.log(sum(math.exp(t - max(terms)) for t in terms)))
        return total[-1]

    for n in (3, 20, 64, 65, 100, 128, 129, 1000, langid.BLOCK * langid.BLOCKS, langid.BLOCK * langid.BLOCKS + 70):
        word = "▁" + "".join(draw.choice("ab" * 8 + "x") for _ in range(n - 1))
        assert langid.forward_long(word, lattice, table) == pytest.approx([direct(word, k) for k in (0, 1)], rel=1e-9)
        if n <= 64:
            assert langid.Scorer(langid.LanguageModel(["x", "y"], pieces, table)).of_words([word])[0] == pytest.approx([direct(word, k) for k in (0, 1)], rel=1e-9)
    vocabulary = langid.read_vocabulary()
    assert max(map(len, vocabulary)) > langid.DENSE_PIECE and langid.Lattice(vocabulary).longest == max(map(len, vocabulary))


def test_languages_without_spaces_are_learned(spark):
    draw = random.Random(3)
    rows = [(i, "".join(draw.choice(letters) for _ in range(200)), lang) for i in range(120) for lang, letters in (("x", "abc"), ("y", "cde"))]
    docs = spark.createDataFrame([(k, t, lang) for k, (_, t, lang) in enumerate(rows)], "doc_id long, text string, lang string")
    got = langid.identify(docs, langid.fit(docs), keep=("doc_id", "lang"))
    assert got.where("lang <> lang_pred").count() == 0


def test_decontamination_edges(spark, empty):
    bench = spark.createDataFrame([(1, text(3, 30)), (1, text(3, 30)), (None, text(9, 30))], "item_id long, text string")
    docs = spark.createDataFrame([(1, text(3, 30)), (1, text(3, 30)), (2, None), (3, ""), (None, text(9, 30))], "doc_id long, text string")
    model = decontaminate.prepare(docs, bench)
    got = Counter((r["doc_id"], r["item_id"]) for r in decontaminate.contaminated(docs, model).collect())
    assert got == Counter({(1, 1): 4, (None, None): 1})  # repeated items and documents give repeated rows, null ids stay null
    assert decontaminate.clean(docs, model).count() == 2
    nothing = decontaminate.prepare(empty, bench)
    assert decontaminate.contaminated(empty, nothing).count() == 0
    none = decontaminate.prepare(docs, bench.limit(0))
    assert decontaminate.contaminated(docs, none).count() == 0 and decontaminate.clean(docs, none).count() == 5


def test_decontamination(docs, spark):
    item = text(77, 40)
    edited = item.split()
    edited[5], edited[20], edited[33] = "one", "two", "three"
    bench = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "two words")], "item_id long, text string")
    more = spark.createDataFrame([(500, text(5, 60) + " " + item + ".", "en", "s", 1, "", "", ""), (501, " ".join(edited), "en", "s", 1, "", "", "")], SCHEMA)
    both = docs.unionByName(more)
    model = decontaminate.prepare(both, bench)
    got = {(r["doc_id"], r["item_id"]): r["score"] for r in decontaminate.contaminated(both, model).collect()}
    assert set(got) == {(500, 1), (501, 1)} and got[500, 1] == pytest.approx(1.0) and 0.8 < got[501, 1] < 1
    assert {r["doc_id"] for r in both.collect()} - {r["doc_id"] for r in decontaminate.clean(both, model).collect()} == {500, 501}


def test_chaining(docs, spark, empty):
    passage = text(91, 80).split()
    fuzzy = list(passage)
    fuzzy[40] = "other"
    rows = [(900, text(3, 50) + " " + " ".join(passage), *["x"] * 2, 1, "", "", ""), (901, text(4, 70) + " " + " ".join(fuzzy) + " tail", *["x"] * 2, 1, "", "", "")]
    both = spark.createDataFrame(rows, SCHEMA)
    (found,) = chaining.fuzzy_passages(both).collect()
    assert (found["doc_id"], found["other_id"]) == (901, 900) and found["start_word"] <= 71 and found["end_word"] >= 149 and found["similarity"] > 0.9
    pairs = {(r["doc_id"], r["other_id"]) for r in chaining.fuzzy_passages(docs).collect()}
    assert {(101, 100), (102, 100)} <= pairs
    assert chaining.fuzzy_passages(empty).count() == 0


def test_quality(docs, empty, spark):
    labels = spark.createDataFrame([(i, int(i % 2), 0) for i in range(1, 40)] + [(3, None, None)], "doc_id long, quality int, toxic int")
    got = quality.scored(docs, quality.fit(docs, labels)).collect()
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7) for r in got)
    assert quality.scored(empty, quality.fit(empty, labels)).count() == 0


def test_quality_edges(docs, spark):
    kind = "doc_id long, quality int, toxic int"
    repeated = spark.createDataFrame([(i, int(i % 2), 0) for i in range(1, 40)] * 2, kind)
    single = spark.createDataFrame([(i, 1, 0) for i in range(1, 40)], kind)
    for labels in (repeated, single, spark.createDataFrame([], kind)):
        got = quality.scored(docs, quality.fit(docs, labels)).collect()
        assert len(got) == docs.count() and all(0 <= r["score"] <= 1 for r in got)


def test_quality_learns_a_word(spark):
    draw = random.Random(2)
    rows = [(i, " ".join([*(draw.choice(WORDS) for _ in range(30)), *(["marker"] * 2 if i % 2 else [])])) for i in range(400)]
    docs = spark.createDataFrame([(i, t, len(t)) for i, t in rows], "doc_id long, text string, n_chars long")
    labels = spark.createDataFrame([(i, i % 2) for i in range(400)], "doc_id long, quality int")
    got = quality.scored(docs, quality.fit(docs, labels)).where(held_out(F.col("doc_id"))).collect()
    right = sum((r["score"] > 0.5) == (r["doc_id"] % 2 == 1) for r in got)
    assert len(got) > 60 and right >= 0.9 * len(got)


def test_factorisation_machine_identity():
    import numpy as np

    draw = np.random.default_rng(0)
    fm = quality.FactorisationMachine(0.1, draw.normal(size=quality.WIDTH), draw.normal(size=(quality.WIDTH, 3)), np.zeros(len(quality.STATISTICS)), np.ones(len(quality.STATISTICS)))
    x = quality.features(pa.array(["a b b c", ""]), pa.array([None, 3], pa.int64()))
    for k in range(2):
        part = slice(x.offsets[k], x.offsets[k + 1])
        at = np.concatenate([x.buckets[part], np.arange(quality.BUCKETS, quality.WIDTH)])
        v = np.concatenate([x.values[part], fm.standard(x.statistics[k])])
        pairs = sum(fm.factors[at[i]] @ fm.factors[at[j]] * v[i] * v[j] for i in range(len(at)) for j in range(i))
        assert fm.margins(x)[k] == pytest.approx(0.1 + fm.linear[at] @ v + pairs)


def tree_rows():
    mit = next(t for k, t in licence_texts.TEMPLATES if k == "MIT" and t.startswith("Permission"))
    bsd = next(t for k, t in licence_texts.TEMPLATES if k == "BSD-3-Clause" and t.startswith("Redis"))
    return [
        (1, "Copyright 2020 Someone\n\n" + mit.replace(". ", ".\n"), "r/a/LICENSE"),
        (2, "code here\nno statement", "r/a/b/c.py"),
        (3, "# Licensed under the\n# Apache License, Version 2.0.\nimport os\n" + "code " * 600, "r/d.py"),
        (4, None, "z/q.py"),
        (5, "text", None),
        (6, bsd, "r/e/f.txt"),
        (7, "x", "r/e/g/h/i.py"),
        (8, "/* " + bsd.replace(", ", ",\n * ") + "\n */\nint main() {}\n" + "code\n" * 700, "s/m.c"),
        (9, "y", "s/n.c"),
        (10, "Released under the MIT License.\n" + "prose without end " * 300, None),
        (10, "Released under the MIT License.\n" + "prose without end " * 300, None),
        (10, "", None),
        (11, "Released under the MIT License.", "r/e/g/COPYING"),
        (11, "Licensed under CC BY-NC 4.0.", "r/e/g/COPYING"),
    ]


@pytest.mark.parametrize("small", [1 << 24, -1])
def test_licences(spark, empty, small):
    tree = spark.createDataFrame(tree_rows(), "doc_id long, text string, path string").withColumns({c: F.lit("clash") for c in ("id", "version", "unit", "licence", "folder", "key")})
    got = Counter((r["doc_id"], r["licence"], r["origin"]) for r in licences.scan(tree, F.col("path"), most_bytes=small).collect())
    assert got == Counter([(1, "MIT", "line"), (2, "MIT", "inherited"), (3, "Apache-2.0", "header"), (4, None, None), (5, None, None), (6, "BSD-3-Clause", "file"), (7, "CC-BY-NC-4.0", "inherited"), (8, "BSD-3-Clause", "header"), (9, None, None), (10, "MIT", "line"), (10, "MIT", "line"), (10, None, None), (11, "MIT", "file"), (11, "CC-BY-NC-4.0", "file")])
    assert licences.scan(empty, F.col("source")).count() == 0


def test_cosines_against_brute_force(spark):
    def terms(t):
        return [x for x in (y.strip(".") for y in re.split(r"[^\w.]+", t.lower().replace("_", " "))) if x]

    rows = spark.createDataFrame(tree_rows(), "id long, text string, path string")
    units = licences.units_of(rows, 2.0)
    texts = [r["unit"] for r in units.collect()]
    df, best = Counter(w for t in texts for w in set(terms(t))), {}

    def vector(t):
        return {w: n * (math.log((1 + len(texts)) / (1 + df[w])) + 1) for w, n in Counter(terms(t)).items()}

    size = lambda v: math.sqrt(sum(x * x for x in v.values()))
    for t in set(texts):
        v = vector(t)
        found = [(round(sum(x * w.get(k, 0) for k, x in v.items()) / (size(v) * size(w)), 9), k2) for k2, s in licence_texts.TEMPLATES if v and size(w := vector(s))]
        top = min(((-min(1.0, c), name) for c, name in found), default=(0, ""))
        if -top[0] >= 0.55:
            best[hashlib.md5(t.encode()).hexdigest()] = (top[1], pytest.approx(-top[0], abs=1e-8))
    assert {r["key"]: (r["licence"], r["cosine"]) for r in licences.recognised(units).collect()} == best
