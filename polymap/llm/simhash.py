"""SimHash near-duplicates with pigeonring candidate filtering.

A fingerprint has 64 bits; two are linked if at most `bits` of them differ. Let the bits be cut into
m = bits + 1 segments on a ring. If the differences add up to at most `bits`, then there is a segment from
which every chain of l consecutive segments differs in at most floor(l * bits / m) bits. So the first
segment of such a chain is equal, the first two differ in at most one bit, and so on. The first two levels
make the join key: the first segment, and the second with one of its `parts` parts left out (a single
differing bit lies in one part only). Pairs that share a key are then tested against the budgets of the
longer chains, and only those that pass get the full Hamming test. Of many fingerprints the first three levels
are the key, with two of the parts of the second and third segment left out.

Nothing quadratic leaves a key: equal fingerprints are merged before, and within a key the linked
fingerprints are found by expanding components (one vectorised comparison for each expanded fingerprint
with those not reached yet); what is returned is a tree over each component, with at most three edges at a
fingerprint. Components over all keys come from minimum labels with pointer jumping.

Defined cases: a null or empty text, or one of white space only, has fingerprint zero, which is linked like
any other; repeated rows are one document; rows of null doc_id get a fingerprint and, if nothing else is
in their component, a null component; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, map_arrow, small_side, spread_join

WIDTH = 64
SEED = 42
U64 = np.uint64


def fingerprint(text: str | None, shingle: int = 4) -> int:
    """SimHash of the word shingles of a text, repeats included."""
    words = (text or "").encode().lower().split()  # of bytes: A-Z only, and ASCII white space only
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    k = min(shingle, len(words))
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(words) - k + 1]
    hashes = np.array([xxhash.xxh64_intdigest(joined[a:b], SEED) for a, b in zip(starts.tolist(), ends[k - 1 :].tolist(), strict=True)], dtype=U64)
    ones = np.zeros(WIDTH, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 14):
        ones += np.unpackbits(hashes[at : at + (1 << 14)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes)).tobytes(), "big")


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, shingle: int = 4) -> DataFrame:
    """doc_id and the fingerprint as a (signed) long, a row for each row."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_arrow(docs, ["doc_id", "text"], lambda batch: [batch.column("doc_id"), [_signed(fingerprint(t.as_py(), shingle)) for t in batch.column("text")]], f"doc_id {kind}, fp long")


def ring(bits: int) -> list[tuple[int, int]]:
    """(first bit, width) of the m = bits + 1 segments."""
    m = bits + 1
    edges = [round(i * WIDTH / m) for i in range(m + 1)]
    return [(a, b - a) for a, b in zip(edges, edges[1:], strict=False)]


def _mask(first: int, width: int) -> int:
    return ((1 << width) - 1) << first


def _left_out(segments: list[tuple[int, int]], parts: int, most: int) -> list[int]:
    """Masks of the segments with `most` of their parts left out, a mask for each choice: of bits that differ in
    `most` places at most, one mask has none."""
    bits = [first + k for first, width in segments for k in range(width)]
    cuts = [round(j * len(bits) / parts) for j in range(parts + 1)]
    cells = [sum(1 << b for b in bits[a:c]) for a, c in zip(cuts, cuts[1:], strict=False)]
    return [sum(cells) - sum(gone) for gone in combinations(cells, most)]


def _rotations(bits: int, parts: int, chain: int = 2) -> list[tuple[int, list[int], list[tuple[int, int]]]]:
    """For each first segment: its number, the key masks, and (mask, budget) of the longer chains.

    The key is the first segment, and of the `chain` - 1 segments after it what remains when the parts that
    may differ under the budget of the chain are left out.
    """
    segments, out = ring(bits), []
    m = len(segments)
    for i in range(m):
        after = [segments[(i + j) % m] for j in range(1, chain)]
        keys = [_mask(*segments[i]) | rest for rest in _left_out(after, parts, chain * bits // m)]
        joined, budgets = 0, []
        for length in range(1, m):
            joined |= _mask(*segments[(i + length - 1) % m])
            if length >= 2:
                budgets.append((joined, length * bits // m))
        out.append((i, keys, budgets))
    return out


def keyed(nodes: DataFrame, rotations: list) -> DataFrame:
    """(slot, masked bits, fp) for each distinct fingerprint: the rows that the candidate join brings together."""
    variants = [(i * len(keys) + j, mask) for i, keys, _ in rotations for j, mask in enumerate(keys)]
    made = F.array(*(F.struct(F.lit(slot).cast("smallint").alias("slot"), F.col("fp").bitwiseAND(F.lit(_signed(mask))).alias("bits")) for slot, mask in variants))
    return nodes.select("fp", F.explode(made).alias("k")).select("k.slot", "k.bits", "fp")


def linked_within(fps: np.ndarray, slot: int, rotations: list, bits: int) -> list[np.ndarray]:
    """Components of the fingerprints of one key, those of two or more members.

    A component grows from one fingerprint: each member is compared once with all that are not reached.
    """
    budgets = rotations[slot // len(rotations[0][1])][2]
    left, out = fps, []
    while len(left) > 1:
        members, queue, left = [left[:1]], [left[0]], left[1:]
        while queue and len(left):
            differ = left ^ queue.pop()
            near = np.ones(len(left), dtype=bool)
            for mask, most in budgets:  # the pigeonring, shortest chain first
                near &= np.bitwise_count(differ & U64(mask)) <= most
            where = np.flatnonzero(near)
            where = where[np.bitwise_count(differ[where]) <= bits]
            if len(where):
                found = left[where]
                members.append(found)
                queue.extend(found)
                left = np.delete(left, where)
        if len(members) > 1:
            out.append(np.concatenate(members))
    return out


def _tree(component: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges that connect a component, at most three at a member, of logarithmic depth."""
    at = np.arange(1, len(component))
    return component[at], component[(at - 1) // 2]


#: Key widths for 4 bits: with chains of 2 segments 15 keys of 21 or 22 bits for each fingerprint, with chains of 3 segments
#: 50 keys of 28 or 29 bits. Beyond this many fingerprints the longer keys shuffle more and compare much less.
WIDE_FROM = 1 << 24


def key_plan(n: int, bits: int) -> tuple[int, int]:
    """(parts, chain) of the keys for n fingerprints; any choice finds the same links."""
    return (5, 3) if n >= WIDE_FROM and bits >= 3 else (3, 2)


def edges_of(nodes: DataFrame, bits: int = 4, parts: int | None = None, chain: int = 2) -> DataFrame:
    """Edges (a, b) between distinct fingerprints, whose components are those of all links.

    Rows of one key are brought together by a shuffle and sorted; they stream through in Arrow batches, and
    a key is held in memory as eight bytes for each distinct fingerprint.
    """
    if parts is None:
        parts, chain = key_plan(nodes.count(), bits)
    rotations = _rotations(bits, parts, chain)
    schema = "a long, b long"

    def find(slot: np.ndarray, key: np.ndarray, fp: np.ndarray):
        turn = np.flatnonzero((slot[1:] != slot[:-1]) | (key[1:] != key[:-1])) + 1
        starts, ends = np.concatenate([[0], turn]), np.concatenate([turn, [len(fp)]])
        size = ends - starts
        pairs = starts[size == 2]
        if len(pairs):  # by far the most frequent case, all at once
            x, y = fp[pairs], fp[pairs + 1]
            ok = np.bitwise_count(x ^ y) <= bits
            yield x[ok], y[ok]
        for k in np.flatnonzero(size > 2):
            for component in linked_within(fp[starts[k] : ends[k]], int(slot[starts[k]]), rotations, bits):
                yield _tree(component)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []  # the last key of what was read, in parts

        def out(found):
            found = list(found)
            if found:
                a, b = (np.concatenate(x).view(np.int64) for x in zip(*found, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            slot, key, fp = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            fp = fp.view(U64) if fp.dtype == np.int64 else fp.astype(np.int64).view(U64)
            tail = len(fp) - 1
            same = (slot == slot[tail]) & (key == key[tail])
            if same.all() and (not held or (held[-1][0][0] == slot[0] and held[-1][1][0] == key[0])):
                held.append((slot, key, fp))
                continue
            cut = int(np.flatnonzero(~same)[-1]) + 1 if not same.all() else 0
            done = [*held, (slot[:cut], key[:cut], fp[:cut])]
            yield from out(find(*(np.concatenate(x) for x in zip(*done, strict=True))))
            held = [(slot[cut:].copy(), key[cut:].copy(), fp[cut:].copy())]
        if held:
            yield from out(find(*(np.concatenate(x) for x in zip(*held, strict=True))))

    rows = keyed(nodes, rotations)
    return rows.repartition("slot", "bits").sortWithinPartitions("slot", "bits").mapInArrow(run, schema).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, label) of all nodes of the edges: the smallest node that each can reach.

    Minimum labels over the edges, then two pointer jumps, until nothing changes. Labels are cut from their
    lineage in each round by a checkpoint.
    """
    ways = F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b"))))
    both = durable(edges.select(ways.alias("way")).select("way.a", "way.b"))
    labels = durable(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("label")).withColumnRenamed("a", "node"))
    while True:
        around = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("label").alias("seen")).withColumnRenamed("a", "node")
        better = labels.join(around, "node").select("node", F.col("label").alias("old"), F.least("label", "seen").alias("label"))
        up = better.select(F.col("node").alias("label"), F.col("label").alias("up"))
        jumped = durable(better.join(up, "label").select("node", "old", F.least("label", "up").alias("label")))
        changed = jumped.where(F.col("label") != F.col("old")).limit(1).count()
        labels = jumped.select("node", "label")
        if not changed:
            return labels


def near_duplicates(docs: DataFrame, shingle: int = 4, bits: int = 4, parts: int | None = None, chain: int = 2) -> DataFrame:
    """doc_id, fp (long) and component_id, the smallest doc_id that is reachable, for each row of docs."""
    prints = durable(fingerprints(docs, shingle))
    nodes = durable(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    labels = components(edges_of(nodes.select("fp"), bits, parts, chain))
    classes = nodes.join(labels, nodes["fp"] == labels["node"]).select("fp", "least", "label")
    smallest = classes.groupBy("label").agg(F.min("least").alias("class_least"))
    grouped = spread_join(classes, smallest, ["label"], by=["fp"]).select("fp", F.col("class_least"))
    named = durable(nodes.join(grouped, "fp", "left").select("fp", F.coalesce("class_least", "least").alias("component_id")))
    return spread_join(prints, named, ["fp"], by=["doc_id"]).select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, shingle: int = 5, bits: int = 4) -> DataFrame:
    """The rows of docs that are not near-duplicates of a document with a smaller doc_id; all columns stay.

    The removed ids are broadcast only when they are measured to be small; else the join shuffles.
    Rows of null doc_id stay.
    """
    found = near_duplicates(docs, shingle, bits)
    gone = durable(found.where(F.col("component_id") != F.col("doc_id")).select(F.col("doc_id").alias("gone_id")).distinct())
    return docs.join(small_side(gone), docs["doc_id"] == F.col("gone_id"), "left_anti")
