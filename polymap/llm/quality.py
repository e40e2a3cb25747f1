"""Quality classifier: a factorisation machine over hashed words, structure statistics and metadata.

score = sigmoid(b + sum_i w_i x_i + 1/2 sum_f ((sum_i v_if x_i)^2 - sum_i v_if^2 x_i^2)), so the pairwise
part takes time linear in the number of features. Fitted by adaptive gradient steps on a bounded sample of
the labelled training fold; every whole text is scored.

Defined cases: null and empty texts are scored from their statistics alone; a null n_chars counts as the
length of the text; with no labelled training rows the score is 0.5; repeated rows give repeated rows;
other columns are ignored. Documents with several labels count once for each.
"""

from __future__ import annotations

import math
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, map_arrow, numbered_words, sums_by_text

BUCKETS = 1 << 14
UPPER, DIGITS, MARKS, SYMBOLS = b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b".,;:!?", b"#*$%&|<>@^~{}[]="
STATISTICS = ("words", "upper", "digits", "marks", "symbols", "bytes_per_word", "different_words", "commonest_word", "lines_per_word", "repeated_lines", "word_after_itself", "mark_words", "metadata_chars")
WIDTH = BUCKETS + len(STATISTICS)


@dataclass
class Features:
    """Of several texts: hashed words with their values, where each text begins among them, and the statistics."""

    buckets: np.ndarray
    values: np.ndarray
    offsets: np.ndarray
    statistics: np.ndarray


def features(texts: pa.Array, n_chars: pa.Array) -> Features:
    codes, offsets, words = numbered_words(texts, lower=True)
    n, width = np.diff(offsets), len(words) + 1
    text = np.repeat(np.arange(len(n)), n)
    pairs, counts = np.unique(text * width + codes, return_counts=True)
    row = pairs // width
    starts = np.searchsorted(row, np.arange(len(n) + 1))
    raw_words = [w.encode() for w in words]
    bucket = np.array([zlib.crc32(w) & (BUCKETS - 1) for w in raw_words] or [0], dtype=np.int64)
    mark = np.array([not any(map(str.isalnum, w)) for w in words] or [False])
    values = counts.astype(float)
    norm = np.sqrt(np.maximum(sums_by_text(values**2, starts), 1.0))
    commonest = np.zeros(len(n))
    np.maximum.at(commonest, row, values)
    again = np.zeros(len(codes), dtype=float)
    if len(codes) > 1:
        again[1:] = (codes[1:] == codes[:-1]) & (text[1:] == text[:-1])
    shares = np.zeros((len(n), 8))
    for k, (raw, given) in enumerate(zip(pc.cast(texts, pa.binary()).to_pylist(), n_chars.to_pylist(), strict=True)):
        raw = raw or b""
        size = max(len(raw), 1)
        lines = [x for x in map(bytes.strip, raw.split(b"\n")) if x]
        shares[k] = [*((len(raw) - len(raw.translate(None, chars))) / size for chars in (UPPER, DIGITS, MARKS, SYMBOLS)), len(raw), len(lines), 1 - len(set(lines)) / max(len(lines), 1), len(raw) if given is None else max(given, 0)]
    least = np.maximum(n, 1)
    statistics = np.column_stack([np.log1p(n), shares[:, :4], np.minimum(shares[:, 4] / least, 60), np.diff(starts) / least, commonest / least, shares[:, 5] / least, shares[:, 6], sums_by_text(again, offsets) / least, sums_by_text(mark[codes].astype(float), offsets) / least, np.log1p(shares[:, 7])])
    return Features(bucket[pairs % width], values / norm[row], starts, statistics)


@dataclass
class FactorisationMachine:
    bias: float
    linear: np.ndarray  # (WIDTH,)
    factors: np.ndarray  # (WIDTH, rank)
    mean: np.ndarray
    spread: np.ndarray

    def standard(self, statistics: np.ndarray) -> np.ndarray:
        return np.clip((statistics - self.mean) / self.spread, -4, 4) / 2

    def margins(self, x: Features) -> np.ndarray:
        """Linear and pairwise parts for each text, the latter from the sums of the factors and of their squares."""
        z = self.standard(x.statistics)
        tail, tail_factors = self.linear[BUCKETS:], self.factors[BUCKETS:]
        vx = self.factors[x.buckets] * x.values[:, None]
        sums = sums_by_text(vx, x.offsets) + z @ tail_factors
        squares = sums_by_text(vx**2, x.offsets) + z**2 @ tail_factors**2
        return self.bias + sums_by_text(self.linear[x.buckets] * x.values, x.offsets) + z @ tail + 0.5 * (sums**2 - squares).sum(axis=1)

    def score(self, x: Features) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margins(x), -30, 30)))


def fit_rows(rows: list[tuple[np.ndarray, np.ndarray, np.ndarray, int]], rank: int = 8, epochs: int = 12, step: float = 0.08, decay: float = 1e-5, seed: int = 7) -> FactorisationMachine:
    """Adaptive gradient descent on the logistic loss, in small batches."""
    statistics = np.array([r[2] for r in rows]).reshape(-1, len(STATISTICS))
    if not rows:
        return FactorisationMachine(0.0, np.zeros(WIDTH), np.zeros((WIDTH, rank)), np.zeros(len(STATISTICS)), np.ones(len(STATISTICS)))
    draw = np.random.default_rng(seed)
    labels = np.array([r[3] for r in rows], dtype=float)
    rate = float(np.clip(labels.mean(), 0.01, 0.99))
    fm = FactorisationMachine(math.log(rate / (1 - rate)), np.zeros(WIDTH), draw.normal(0, 0.02, (WIDTH, rank)), statistics.mean(axis=0), statistics.std(axis=0) + 1e-6)
    tail = np.arange(BUCKETS, WIDTH)
    at = [np.concatenate([r[0], tail]).astype(np.int64) for r in rows]
    xs = [np.concatenate([r[1], fm.standard(r[2])]) for r in rows]
    seen_w, seen_v, seen_b = np.full(WIDTH, 1e-6), np.full((WIDTH, rank), 1e-6), 1e-6
    for _ in range(epochs):
        order = draw.permutation(len(rows))
        for start in range(0, len(order), 32):
            batch = order[start : start + 32]
            where = np.concatenate([at[k] for k in batch])
            x = np.concatenate([xs[k] for k in batch])
            first = np.concatenate([[0], np.cumsum([len(at[k]) for k in batch])[:-1]])
            row = np.repeat(np.arange(len(batch)), [len(at[k]) for k in batch])
            vx = fm.factors[where] * x[:, None]
            sums = np.add.reduceat(vx, first, axis=0)
            margin = fm.bias + np.add.reduceat(fm.linear[where] * x, first) + 0.5 * (sums**2 - np.add.reduceat(vx**2, first, axis=0)).sum(axis=1)
            error = (1 / (1 + np.exp(-np.clip(margin, -30, 30))) - labels[batch]) / len(batch)
            used, back = np.unique(where, return_inverse=True)
            ex = error[row] * x
            grad_w = np.bincount(back, weights=ex, minlength=len(used)) + decay * fm.linear[used]
            per = ex[:, None] * (sums[row] - vx)
            grad_v = np.stack([np.bincount(back, weights=per[:, f], minlength=len(used)) for f in range(rank)], axis=1) + decay * fm.factors[used]
            seen_w[used] += grad_w**2
            seen_v[used] += grad_v**2
            seen_b += error.sum() ** 2
            fm.linear[used] -= step * grad_w / np.sqrt(seen_w[used])
            fm.factors[used] -= step * 0.25 * grad_v / np.sqrt(seen_v[used])
            fm.bias -= step * error.sum() / math.sqrt(seen_b)
    return fm


def fit(docs: DataFrame, labels: DataFrame, sample: int = 4000) -> FactorisationMachine:
    """Fit on at most `sample` labelled training rows, chosen by the hash of doc_id; whole texts.

    `sample` is the documented bound of the training set; held-out rows are never read.
    """
    marked = labels.select(F.col("doc_id").alias("label_id"), F.col("quality").cast("int").alias("label")).where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    chosen = marked.orderBy(F.xxhash64("label_id", F.lit("quality-sample")), "label_id", "label").limit(sample)
    rows = docs.select("doc_id", "text", "n_chars").join(F.broadcast(chosen), F.col("doc_id") == F.col("label_id"))

    def work(batch: pa.RecordBatch) -> list:
        x = features(batch.column("text"), batch.column("n_chars"))
        parts = [slice(a, b) for a, b in zip(x.offsets, x.offsets[1:], strict=False)]
        return [[x.buckets[p] for p in parts], [x.values[p].astype(np.float32) for p in parts], list(x.statistics), batch.column("label")]

    found = map_arrow(rows, ["text", "n_chars", "label"], work, "b array<int>, v array<float>, s array<double>, label int").toLocalIterator(prefetchPartitions=True)
    data = [(np.array(r["b"], dtype=np.int32), np.array(r["v"], dtype=float), np.array(r["s"]), r["label"]) for r in found]
    data.sort(key=lambda r: (r[2].tolist(), r[3]))  # the same order in every run
    return fit_rows(data)


def scored(docs: DataFrame, model: FactorisationMachine, threshold: float = 0.7) -> DataFrame:
    """doc_id, score and predicted, a row for each row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def work(batch: pa.RecordBatch) -> list:
        p = shared.value.score(features(batch.column("text"), batch.column("n_chars")))
        return [batch.column("doc_id"), p, (p >= threshold).astype(np.int32)]

    return map_arrow(docs, ["doc_id", "text", "n_chars"], work, f"doc_id {kind}, score double, predicted int")
