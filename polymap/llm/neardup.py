"""Near-duplicates by the exact Jaccard similarity of word shingles.

Candidates come from two sides. Fingerprints of the shingles (64 bits) are brought together by the ring of
their segments, at RING_BITS differing bits. Pairs near 0.8 differ in 16 to 18 bits, where the ring's segments
are under four bits wide and part no pairs; so what is beyond the ring is found by bands of min-hashes: with
25 bands of 4, a pair at a similarity of 0.8 shares none with a probability of (1 - 0.8 ** 4) ** 25, about two
in a million, and more similar pairs less often. Each candidate of either side is then tested on its shingle
sets, so nothing below the threshold is linked.

Equal texts are one node. In a band's key the nodes are first tested against the smallest and the greatest
node only. Of a key that this leaves in several components, each node is tested with those of other components,
which merge as links are found. So the linked pairs of a key end in one component, and no pairs are written
out. A key of many nodes or bytes is cut in blocks by the hash of the node, and two blocks at a time are
brought together, so no task holds more than two blocks, whatever the size of a key.

Defined cases: texts without words are copies of each other; a text of fewer words than a shingle is one
shorter shingle; rows of null doc_id link others and stay.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ASCII_SPACE, durable, map_arrow, numbered_words, small_side, spread_join
from .simhash import _signed, components, edges_of, fingerprint

BANDS, IN_BAND = 25, 4
RING_BITS = 4
U64 = np.uint64
ODD = U64(0x9E3779B97F4A7C15)
DRAW = np.random.default_rng(42)
FACTORS = DRAW.integers(0, 1 << 31, BANDS * IN_BAND, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
SHIFTS = DRAW.integers(0, 1 << 32, BANDS * IN_BAND, dtype=np.uint32)
BLOCK = 1 << 15  # shingles at a time, which stay in the cache
BLOCK_NODES, BLOCK_BYTES = 1000, 8 << 20  # about, of a block of a key's nodes


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U64(31))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(30))


def shingles(texts: pa.Array, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the k-word shingles of all texts, repeats included, and where each text begins."""
    codes, offsets, unique = numbered_words(texts)
    words = np.array([xxhash.xxh64_intdigest(w.encode().lower()) for w in unique], dtype=U64)[codes] if len(codes) else np.zeros(0, U64)
    n, sizes = len(words), np.diff(offsets)
    ends = np.repeat(offsets[1:], sizes)
    firsts = np.repeat(offsets[:-1], sizes)
    place = np.arange(n)
    out = np.zeros(n, dtype=U64)
    for j in range(k):  # words beyond the end of a text count as nothing
        there = np.flatnonzero(place + j < ends)
        out *= ODD
        out[there] += words[there + j]
    kept = (place + k <= ends) | (place == firsts)
    return _mix(out[kept]), np.concatenate([[0], np.cumsum(kept)])[offsets]


def bands(texts: pa.Array, k: int) -> pa.Array:
    """The keys of the bands of each text (none for a text without words)."""
    hashes, offsets = shingles(texts, k)
    sizes = np.diff(offsets)
    full = np.flatnonzero(sizes)
    short, low = (hashes >> U64(32)).astype(np.uint32), np.full((BANDS * IN_BAND, len(full)), 0xFFFFFFFF, dtype=np.uint32)
    starts = offsets[:-1][full]
    for a in range(0, len(short), BLOCK):
        b = min(a + BLOCK, len(short))
        first, last = np.searchsorted(starts, a, side="right") - 1, np.searchsorted(starts, b, side="left")
        cuts, block = np.maximum(starts[first:last] - a, 0), short[a:b]
        for f in range(BANDS * IN_BAND):
            found = np.minimum.reduceat(block * FACTORS[f] + SHIFTS[f], cuts)
            np.minimum(low[f, first:last], found, out=low[f, first:last])
    keys = np.zeros((len(full), BANDS), dtype=U64)
    for band in range(BANDS):
        key = np.full(len(full), band, dtype=U64)
        for f in range(band * IN_BAND, (band + 1) * IN_BAND):
            key = _mix(key * ODD + low[f].astype(U64))
        keys[:, band] = key
    ends = np.concatenate([[0], np.cumsum(sizes > 0)]) * BANDS
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(keys.ravel().view(np.int64)))


def node(text: Column) -> Column:
    """The number of a text: equal texts are one node, and those without words are node zero."""
    return F.when(F.btrim(F.coalesce(text, F.lit("")), F.lit(ASCII_SPACE)) == "", F.lit(0).cast("long")).otherwise(F.xxhash64(text))


def similar(pairs: DataFrame, texts: DataFrame, k: int, least: float) -> DataFrame:
    """The pairs (a, b) of nodes whose shingle sets have a Jaccard similarity of `least` or more."""

    def work(batch: pa.RecordBatch) -> list:
        a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
        unique = dict(zip(a, batch.column("text_a"), strict=True)) | dict(zip(b, batch.column("text_b"), strict=True))
        hashes, offsets = shingles(pa.array([t.as_py() for t in unique.values()], pa.string()), k)
        sets = {i: np.unique(hashes[offsets[j] : offsets[j + 1]]) for j, i in enumerate(unique)}
        out = []
        for i, j in zip(a, b, strict=True):
            x, y = sets[i], sets[j]
            both = len(np.intersect1d(x, y, assume_unique=True))
            if both >= least * (len(x) + len(y) - both) - 1e-9:
                out.append((i, j))
        return [[p[0] for p in out], [p[1] for p in out]]

    one = spread_join(pairs, texts.select(F.col("node").alias("a"), F.col("text").alias("text_a")), ["a"], by=["b"])
    both = spread_join(one, texts.select(F.col("node").alias("b"), F.col("text").alias("text_b")), ["b"], by=["a"], counted=pairs)
    return map_arrow(both, ["a", "b", "text_a", "text_b"], work, "a long, b long", text=("text_a", "text_b"))


def merged(node: np.ndarray, label: np.ndarray, texts: pa.Array, k: int, least: float) -> list[tuple[int, int]]:
    """Links (a, b) that join all components of a key between which a pair has a similarity of `least` or more."""
    hashes, offsets = shingles(texts, k)
    owner = np.repeat(np.arange(len(node)), np.diff(offsets))
    order = np.lexsort((hashes, owner))
    hashes = hashes[order]
    new = np.ones(len(hashes), dtype=bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    _, codes = np.unique(hashes[new], return_inverse=True)
    n = np.bincount(owner[new], minlength=len(node))
    ends = np.concatenate([[0], np.cumsum(n)])
    there, label, out = np.zeros(len(codes) + 1, dtype=bool), label.copy(), []
    for i in range(len(node) - 1):
        fit = (label[i + 1 :] != label[i]) & (np.minimum(n[i + 1 :], n[i]) >= least * np.maximum(n[i + 1 :], n[i]) - 1e-9)
        if not fit.any():
            continue
        at = i + 1 + np.flatnonzero(fit)
        own = codes[ends[i] : ends[i + 1]]
        there[own] = True
        lengths = n[at]
        firsts = np.concatenate([[0], np.cumsum(lengths)[:-1]])
        where = np.repeat(ends[at] - firsts, lengths) + np.arange(lengths.sum())
        both = np.add.reduceat(there[codes[where]].astype(np.int64), firsts)
        there[own] = False
        for j in at[both >= least * (n[at] + n[i] - both) - 1e-9].tolist():
            if label[j] != label[i]:
                label[label == label[j]] = label[i]
                out.append((int(node[i]), int(node[j])))
    return out


def in_blocks(rows: DataFrame, block_nodes: int = BLOCK_NODES, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """rows (key, node, label, bytes) with blocks `one` and `two`: a row for each pair of blocks that its block is in.

    A key of one block is one group; of more, any two nodes meet in a pair of different blocks.
    """
    parts = F.greatest(F.ceil(F.count("*") / block_nodes), F.ceil(F.sum("bytes") / block_bytes)).cast("int")
    keys = rows.groupBy("key").agg(parts.alias("parts")).where("parts > 1")
    cut = rows.join(small_side(durable(keys)), "key", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    own = cut.withColumn("own", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    others = F.filter(F.sequence(F.lit(0), F.col("parts") - 1), lambda other: other != F.col("own"))
    paired = own.withColumn("other", F.explode(F.when(F.col("parts") > 1, others).otherwise(F.array(F.lit(0)))))
    return paired.select("key", F.least("own", "other").alias("one"), F.greatest("own", "other").alias("two"), "node", "label")


def across(rows: DataFrame, texts: DataFrame, k: int, least: float, block_nodes: int = BLOCK_NODES, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The links (a, b) that are missing within the keys of rows (key, node, label, bytes), a stored table; texts: (node, text)."""
    shape = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []  # of the last group read
        last: tuple[int, ...] = ()

        def out() -> Iterator[pa.RecordBatch]:
            one = pa.Table.from_batches(held).combine_chunks()
            text = one.column("text").combine_chunks()
            found = merged(one.column("node").to_numpy(), one.column("label").to_numpy(), text, k, least)
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], schema=shape)

        for batch in batches:
            if not batch.num_rows:
                continue
            group = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("key", "one", "two")], axis=1)
            turn = np.flatnonzero((group[1:] != group[:-1]).any(axis=1)) + 1
            for a, b in zip([0, *turn.tolist()], [*turn.tolist(), len(group)], strict=True):
                if held and last != tuple(group[a].tolist()):
                    yield from out()
                    held.clear()
                last = tuple(group[a].tolist())
                held.append(batch.slice(a, b - a))
        if held:
            yield from out()

    group = ["key", "one", "two"]
    return in_blocks(rows, block_nodes, block_bytes).join(texts, "node").select(*group, "node", "label", "text").repartition(*group).sortWithinPartitions(*group, "node").mapInArrow(run, "a long, b long")


def lifted(labels: DataFrame, more: DataFrame) -> DataFrame:
    """(node, label) when the links `more` (a, b) are added to the components (node, label).

    Only the components that the links join are labelled anew.
    """
    of_a = labels.select(F.col("node").alias("a"), F.col("label").alias("label_a"))
    of_b = labels.select(F.col("node").alias("b"), F.col("label").alias("label_b"))
    named = more.join(of_a, "a", "left").join(of_b, "b", "left")
    joined = named.select(F.coalesce("label_a", "a").alias("a"), F.coalesce("label_b", "b").alias("b")).where("a <> b").distinct()
    up = components(joined)
    known = labels.join(up.select(F.col("node").alias("label"), F.col("label").alias("up")), "label", "left")
    return known.select("node", F.coalesce("up", "label").alias("label")).union(up.join(labels, "node", "left_anti").select("node", "label"))


def ringed(nodes: DataFrame, bits: int = RING_BITS) -> DataFrame:
    """Candidates (a, b) among nodes (node, fp): those of one fingerprint with its first, and the first ones along the ring's edges."""
    firsts = durable(nodes.groupBy("fp").agg(F.min("node").alias("first")))
    same = spread_join(nodes.select("node", "fp"), firsts, ["fp"], by=["node"]).where("node <> first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    edges = edges_of(firsts.select("fp"), bits).withColumnsRenamed({"a": "fp_a", "b": "fp_b"})
    of_a, of_b = (firsts.select(F.col("fp").alias(f"fp_{c}"), F.col("first").alias(c)) for c in "ab")
    near = edges.join(of_a, "fp_a").join(of_b, "fp_b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    return durable(same.union(near).distinct())


def links(docs: DataFrame, shingle: int, least: float) -> tuple[DataFrame, DataFrame]:
    """(node, doc_id) of all rows, and (node, label) of the nodes that are similar to another."""
    marked = docs.select("doc_id", node(F.col("text")).alias("node"), "text")
    rows = durable(marked.select("doc_id", "node"))
    prints = lambda texts: [_signed(fingerprint(t.as_py(), shingle)) for t in texts]
    made = map_arrow(marked, ["node", "text"], lambda batch: [batch.column("node"), bands(batch.column("text"), shingle), prints(batch.column("text"))], "node long, bands array<long>, fp long")
    nodes = durable(made.dropDuplicates(["node"]))
    keyed = nodes.select("node", F.explode("bands").alias("key"))
    ends = keyed.groupBy("key").agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low < high")
    members = durable(keyed.join(ends, "key"))
    ring = ringed(nodes.where("node <> 0").select("node", "fp"))
    needed = durable(members.select(F.col("node").alias("needed")).union(ring.select(F.explode(F.array("a", "b")))).distinct())
    texts = durable(marked.join(small_side(needed), F.col("node") == F.col("needed"), "left_semi").groupBy("node").agg(F.first("text").alias("text")))
    hubs = members.select(F.explode(F.array("low", "high")).alias("hub"), "node").where("hub <> node")
    tested = durable(hubs.select(F.least("hub", "node").alias("a"), F.greatest("hub", "node").alias("b")).union(ring.select("a", "b")).distinct())
    edges = durable(similar(tested, texts, shingle, least))
    labels = components(edges)
    named = members.select("key", "node").join(labels, "node", "left").select("key", "node", F.coalesce("label", "node").alias("label"))
    apart = named.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("key")
    left = durable(named.join(apart, "key").join(texts.select("node", F.octet_length("text").alias("bytes")), "node"))
    more = durable(across(left, texts, shingle, least).distinct())
    return rows, lifted(labels, more) if not more.isEmpty() else labels


def keep_one(docs: DataFrame, shingle: int = 5, least: float = 0.8) -> DataFrame:
    """The rows of docs that no chain of similar documents links with a smaller doc_id; all columns stay.

    The removed ids are broadcast only when they are measured to be small; else the join shuffles.
    """
    rows, labels = links(docs, shingle, least)
    named = spread_join(rows, labels, ["node"], "left", by=["doc_id"]).select("doc_id", F.coalesce("label", "node").alias("label"))
    smallest = named.groupBy("label").agg(F.min("doc_id").alias("least_id"))
    gone = durable(spread_join(named, smallest, ["label"], by=["doc_id"]).where("doc_id <> least_id").select(F.col("doc_id").alias("gone_id")).distinct())
    return docs.join(small_side(gone), docs["doc_id"] == F.col("gone_id"), "left_anti")
