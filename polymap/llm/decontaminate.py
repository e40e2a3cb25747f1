"""Benchmark decontamination: n-gram seeds, then Smith-Waterman alignment of words.

All n-grams of the test items are counted in all documents, and each that is in a document is a seed. (The
rarest alone would not do: in an edited copy it may be broken, and intact only in another document.) So no
cap is needed, and a copy is missed only if no n of its words in a row are left. A document that contains
seeds of an item is aligned with it around the diagonals on which they lie; the score is the local alignment
score over that of the whole item, so paraphrased and edited copies are found as well.

The items are the small side: they are collected only behind a check of their number of words
(`most_item_words`), and a larger benchmark is to be given in parts.

Defined cases: null and empty documents or items match nothing; items of fewer words than an n-gram are
matched as a whole (their words form one shorter n-gram); repeated items and documents give repeated rows;
other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_arrow, numbered_words, pieces

MARKS = b".,;:!?\"'()[]{}<>|*#$%&"
MATCH, MISMATCH, GAP = 1.0, -0.6, 0.6


def tokens(text: str | None) -> list[bytes]:
    """Words in lower case without punctuation marks."""
    return (text or "").lower().encode().translate(None, MARKS).split()


@dataclass
class Benchmark:
    """Items as numbered words, and their n-grams; `seeds` maps an n-gram to its (item, position) pairs."""

    ids: list[int]
    words: dict[bytes, int]
    items: list[np.ndarray]
    n: int
    grams: dict[tuple, int]
    seeds: dict[int, list[tuple[int, int]]] | None = None
    tables: list | None = None

    @classmethod
    def build(cls, rows: list[tuple], n: int) -> Benchmark:
        words: dict[bytes, int] = {}
        ids, items, grams = [], [], {}
        for i, text in rows:
            found = tokens(text)
            if found:
                ids.append(i)
                items.append(np.array([words.setdefault(w, len(words)) for w in found], dtype=np.int64))
        for item in items:
            for g in cls.grams_of(item, n):
                grams.setdefault(g, len(grams))
        return cls(ids, words, items, n, grams)

    @staticmethod
    def grams_of(item: np.ndarray, n: int) -> list[tuple]:
        x = item.tolist()
        return [tuple(x[i : i + n]) for i in range(max(1, len(x) - n + 1))]

    def choose(self, found_in: dict[int, int]) -> None:
        """Take the n-grams that are found in a document as seeds."""
        self.seeds = {}
        for k, item in enumerate(self.items):
            for at, g in enumerate(self.grams_of(item, self.n)):
                if found_in.get(self.grams[g], 0):
                    self.seeds.setdefault(self.grams[g], []).append((k, at))

    def numbered(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The words of all texts as numbers (-1: in no item), and where each text begins."""
        codes, offsets, unique = numbered_words(texts)
        own = np.full(len(unique), -1, dtype=np.int64)
        for k, w in enumerate(unique):
            bare = w.lower().encode().translate(None, MARKS)
            own[k] = self.words.get(bare, -1) if bare else -2
        x = own[codes]
        kept = x != -2  # words of marks only
        return x[kept], np.concatenate([[0], np.cumsum(kept)])[offsets]

    def hits(self, x: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions and numbers of the n-grams of items in numbered words; none crosses the end of a text."""
        places, numbers_found = [], []
        ends = np.repeat(offsets[1:], np.diff(offsets))
        for size, keys, numbers in self.lookup():
            n = len(x) - size + 1
            if n < 1:
                continue
            known = x[:n] >= 0
            for j in range(1, size):
                known &= x[j : j + n] >= 0
            where = np.flatnonzero(known)
            where = where[where + size <= ends[where]]
            key = x[where]
            for j in range(1, size):
                key = key * len(self.words) + x[where + j]
            at = np.searchsorted(keys, key)
            at[at == len(keys)] = 0
            same = keys[at] == key
            places.append(where[same])
            numbers_found.append(numbers[at[same]])
        if not places:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate(places), np.concatenate(numbers_found)

    def lookup(self) -> list[tuple[int, np.ndarray, np.ndarray]]:
        """For each size of n-gram: the n-grams as sorted integers, in base (number of words), and their numbers."""
        if self.tables is None:
            self.tables, base = [], len(self.words)
            if base**self.n >= 2**63:
                raise ValueError(f"{base} different words are too many for {self.n}-grams; give the benchmark in parts")
            for size in sorted({len(g) for g in self.grams}):
                of_size = [(sum(w * base ** (size - 1 - j) for j, w in enumerate(g)), k) for g, k in self.grams.items() if len(g) == size]
                keys, numbers = (np.array(c, dtype=np.int64) for c in zip(*sorted(of_size), strict=True))
                self.tables.append((size, keys, numbers))
        return self.tables

    def present(self, item: int, piece: np.ndarray) -> int:
        """How many words of an item, repeats included, are found somewhere in a piece of text."""
        there = np.zeros(len(self.words) + 1, dtype=bool)
        there[piece[piece >= 0]] = True
        return int(there[self.items[item]].sum())


def smith_waterman(item: np.ndarray, text: np.ndarray) -> tuple[float, int]:
    """Best local alignment score of two word sequences, and its end in the text."""
    ramp = GAP * np.arange(len(text) + 1)
    above, best, end = np.zeros(len(text) + 1), 0.0, 0
    for w in item:
        row = np.zeros(len(text) + 1)
        np.maximum(above[:-1] + np.where(text == w, MATCH, MISMATCH), above[1:] - GAP, out=row[1:])
        np.maximum(row, 0, out=row)
        row = np.maximum.accumulate(row + ramp) - ramp  # gaps along the text
        top = int(row.argmax())
        if row[top] > best:
            best, end = float(row[top]), top
        above = row
    return best, end


def matches(bench: Benchmark, texts: pa.Array, least: float) -> list[tuple[int, int, float, int]]:
    """(text, item, score, end word) of the items that the texts contain, the best alignment of each pair."""
    words, offsets = bench.numbered(texts)
    at, gram = bench.hits(words, offsets)
    chosen = np.zeros(len(bench.grams) + 1, dtype=bool)
    chosen[list(bench.seeds)] = True
    seeds = chosen[gram]
    at, gram = at[seeds], gram[seeds]
    text = np.searchsorted(offsets, at, side="right") - 1
    found: dict[tuple[int, int], set[int]] = {}
    for t, p, g in zip(text.tolist(), (at - offsets[text]).tolist(), gram.tolist(), strict=True):
        for k, start in bench.seeds[g]:
            found.setdefault((t, k), set()).add(p - start)
    out = []
    for (t, k), diagonals in found.items():
        item, x = bench.items[k], words[offsets[t] : offsets[t + 1]]
        pad = len(item) // 3 + 3
        # Diagonals less than a pad apart share an alignment window, which is limited by the item's length.
        best, end, windows = 0.0, 0, []
        for d in sorted(diagonals):
            if windows and d - windows[-1][1] <= pad and d - windows[-1][0] <= 4 * pad:
                windows[-1][1] = d
            else:
                windows.append([d, d])
        for a, b in windows:
            lo, hi = max(0, a - pad), min(len(x), b + len(item) + pad)
            piece = x[lo:hi]
            if bench.present(k, piece) < least * len(item):
                continue  # an alignment cannot match more words than both have
            score, stop = smith_waterman(item, piece)
            if score > best:
                best, end = score, lo + stop
        if best >= least * len(item):
            out.append((t, bench.ids[k], best / len(item), end))
    return out


def prepare(docs: DataFrame, benchmark: DataFrame, n: int = 3, most_item_words: int = 2_000_000) -> Benchmark:
    """Collect the items (their size checked), count their n-grams over all documents and choose the seeds."""
    rows = benchmark.select("item_id", "text").where(F.col("text").isNotNull())
    size = rows.agg(F.coalesce(F.sum(F.regexp_count("text", F.lit(r"\S+"))), F.lit(0))).first()[0]
    if size > most_item_words:
        raise ValueError(f"the benchmark has {size} words, more than {most_item_words}; give it in parts")
    bench = Benchmark.build([tuple(r) for r in rows.orderBy("item_id", "text").collect()], n)
    shared = docs.sparkSession.sparkContext.broadcast(bench)

    def count(batch: pa.RecordBatch) -> list:
        words, offsets = shared.value.numbered(batch.column(0))
        at, gram = shared.value.hits(words, offsets)
        text = np.searchsorted(offsets, at, side="right")
        once = np.unique(text * len(shared.value.grams) + gram) % len(shared.value.grams)
        found, n = np.unique(once, return_counts=True)
        return [found, n]

    if not bench.items:
        bench.choose({})
        return bench
    counted = map_arrow(docs, ["text"], count, "gram int, n long").groupBy("gram").agg(F.sum("n").alias("n"))
    bench.choose({r["gram"]: r["n"] for r in counted.collect()})  # at most one row for each n-gram of the items
    return bench


def contaminated(docs: DataFrame, bench: Benchmark, least: float = 0.5) -> DataFrame:
    """(doc_id, item_id, score, end_word) for each document and item that align with a score of `least` or more."""
    shared = docs.sparkSession.sparkContext.broadcast(bench)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def work(batch: pa.RecordBatch) -> list:
        found = matches(shared.value, batch.column("text"), least)
        return [batch.column("doc_id").take(pa.array([f[0] for f in found], pa.int64())), *([f[j] for f in found] for j in (1, 2, 3))]

    return map_arrow(docs, ["doc_id", "text"], work, f"doc_id {kind}, item_id long, score double, end_word int")


def clean(docs: DataFrame, bench: Benchmark, least: float = 0.5) -> DataFrame:
    """The rows of docs that align with no item; all columns pass through and no row moves."""
    shared = docs.sparkSession.sparkContext.broadcast(bench)

    @F.arrow_udf("boolean")
    def free(texts: pa.Array) -> pa.Array:
        out = []
        for piece in pieces(pa.RecordBatch.from_arrays([texts], names=["text"]), 0):
            hit = {f[0] for f in matches(shared.value, piece.column(0), least)}
            out.extend(k not in hit for k in range(piece.num_rows))
        return pa.array(out, type=pa.bool_())

    return docs.where(free(F.col("text")))
