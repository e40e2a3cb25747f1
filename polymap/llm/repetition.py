"""Quality rules on repetition inside a text, from a suffix array over its words.

Prefix doubling ranks the k-word substrings at every position for k = 1, 2, 4, ...; the last ranks are the
suffix array, and the ranks of all levels give the longest common prefix of neighbours in it by binary
descent. A position starts a repeat as long as the larger of its two neighbouring common prefixes: that is
the longest of the maximal repeated substrings (intervals of the common-prefix array) with an occurrence
there, so the union of these spans is the union of the spans of all maximal repeats. A text fails if the
repeats of `least` words or more cover too large a fraction of its words, or if the longest repeat is both
long and a large fraction of the text.

Defined cases: null and empty texts have zero words and fail the base rule (fewer than 20 words); repeated
rows give repeated rows; other columns are ignored. A text is handled whole, in memory linear in its length
times the logarithm of its longest repeat.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import map_arrow, numbered_words, sums_by_text

SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"
WINDOW = 8
SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, covered double, longest_repeat long"


@dataclass(frozen=True)
class Limits:
    least: int = 5  # words of a repeat that counts
    covered: float = 0.4  # of the words
    longest: float = 0.25  # of the words
    longest_words: int = 16


def suffix_levels(codes: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Ranks of the substrings of 1, 2, 4, ... words at each position of all texts, until all are different.

    Equal ranks mean equal substrings of the same text; the end of a text sorts before all words. A rank is
    the place of the first of its group, so those already unique keep it and only the others are sorted again.
    """
    n = len(codes)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    ends = offsets[1:][text] if n else offsets[:0]
    key = text * (int(codes.max(initial=0)) + 1) + codes
    active = np.argsort(key)
    levels: list[np.ndarray] = []
    rank, k = np.zeros(n, dtype=np.int64), 1
    key = key[active]
    while True:
        start = np.concatenate([[True], key[1:] != key[:-1]]) if len(key) else np.zeros(0, bool)
        first = np.flatnonzero(start)
        place = np.repeat(first, np.diff(np.append(first, len(key))))  # of each one's group among those sorted
        if levels:
            old = rank[active]
            new_old = np.concatenate([[True], old[1:] != old[:-1]])
            where = np.flatnonzero(new_old)
            place = place - np.repeat(where, np.diff(np.append(where, len(old)))) + old
            rank = rank.copy()
        rank[active] = place
        levels.append(rank)
        size = np.diff(np.append(first, len(key)))
        active = active[np.repeat(size > 1, size)]
        if not len(active):
            return levels
        later = active + k
        inside = later < ends[active]
        second = np.zeros(len(active), dtype=np.int64)
        second[inside] = rank[later[inside]] + 1
        key = rank[active] * (n + 2) + second
        order = np.argsort(key)
        active, key, k = active[order], key[order], 2 * k


def longest_repeats(levels: list[np.ndarray], least: int) -> np.ndarray:
    """For each position the length of the longest repeat that starts there; 0 if below `least`."""
    n = len(levels[0])
    out = np.zeros(n, dtype=np.int64)
    floor = least.bit_length() - 1
    if n < 2 or floor >= len(levels):
        return out
    suffixes = np.empty(n, dtype=np.int64)
    suffixes[levels[-1]] = np.arange(n)
    near = np.flatnonzero(levels[floor][suffixes[:-1]] == levels[floor][suffixes[1:]])
    a, b = suffixes[near], suffixes[near + 1]
    left, right = a.copy(), b.copy()
    common = np.zeros(len(near), dtype=np.int64)
    for j in range(len(levels) - 1, -1, -1):
        inside = np.maximum(a, b) < n
        same = inside.copy()
        same[inside] = levels[j][a[inside]] == levels[j][b[inside]]
        step = same.astype(np.int64) << j
        common, a, b = common + step, a + step, b + step
    common[common < least] = 0
    np.maximum.at(out, left, common)
    np.maximum.at(out, right, common)
    return out


def _covered(starts: np.ndarray, lengths: np.ndarray, n: int) -> np.ndarray:
    """Which of n positions lie in a span."""
    marks = np.bincount(starts, minlength=n + 1) - np.bincount(starts + lengths, minlength=n + 1)
    return np.cumsum(marks[:-1]) > 0


def judge(texts: pa.Array, limits: Limits = Limits()) -> list:
    """The columns of SCHEMA for texts, each judged by itself."""
    codes, offsets, _ = numbered_words(texts)
    total, n = len(codes), np.diff(offsets)
    windows = covered = longest = np.zeros(len(n), dtype=np.int64)
    if total:
        levels = suffix_levels(codes, offsets)
        depth = WINDOW.bit_length() - 1
        if depth < len(levels):
            repeated = np.flatnonzero(np.bincount(levels[depth], minlength=total)[levels[depth]] > 1)
            windows = sums_by_text(_covered(repeated, np.full(len(repeated), WINDOW), total).astype(np.int64), offsets)
        length = longest_repeats(levels, limits.least)
        starts = np.flatnonzero(length)
        covered = sums_by_text(_covered(starts, length[starts], total).astype(np.int64), offsets)
        longest = np.zeros(len(n), dtype=np.int64)
        np.maximum.at(longest, np.repeat(np.arange(len(n)), n), length)
    word_chars, symbols, repeated_lines = [], [], []
    for text in texts.to_pylist():
        text = text or ""
        word_chars.append(len(text) - sum(map(text.count, SPACES)))
        symbols.append(sum(map(text.count, SYMBOLS)))
        lines = [x for x in text.split("\n") if x.strip(SPACES)]
        repeated_lines.append(len(lines) - len(set(lines)))
    failed = (n < 20) | (100 * windows > 30 * n)
    share = covered / np.maximum(n, 1)
    bad = (share > limits.covered) | ((longest >= limits.longest_words) & (longest > limits.longest * n))
    return [n, word_chars, symbols, repeated_lines, windows, failed, ~failed & ~bad, share, longest]


def repetition_rules(docs: DataFrame, limits: Limits = Limits()) -> DataFrame:
    """doc_id and the columns of SCHEMA, a row for each row of docs."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    return map_arrow(docs, ["doc_id", "text"], lambda batch: [batch.column("doc_id"), *judge(batch.column("text"), limits)], f"doc_id {kind}, {SCHEMA}")
