"""Language identification with unigram piece models, summed over all segmentations.

The pieces are those of a fixed public tokenizer vocabulary. Each language has a probability for every
piece, fitted by expectation maximisation on a bounded sample of the labelled training fold. A text is
scored, for each language, by the forward algorithm: the probability of a word is the sum over all of its
segmentations into pieces of the product of their probabilities, and white space always ends a piece.
Words are scored once for each worker and looked up afterwards. Unbroken runs of any length are summed whole:
the forward algorithm is linear in the sums before a block, so the blocks of a long run are computed side by
side as matrices and then multiplied in order.

Defined cases: unbroken runs longer than FIT_RUN code points are cut at its multiples for fitting only; null and letterless texts give `und` with score 0; an empty training set makes every text
`und`; a null doc_id is not held out; repeated rows give repeated rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_out, map_arrow, numbered_words, pieces, sums_by_text

DEFAULT_VOCABULARY = "/opt/tokenizers/piece_bpe_32k.model"
WORD_START = "▁"
DENSE_PIECE = 8  # code points; the places of longer pieces are looked for only where such a beginning is found
BLOCK = 64  # code points of a block of a long run, and the longest word that is summed at one go
BLOCKS = 256  # of a long run at a time
FIT_RUN = 32  # code points
UNKNOWN = 1e-7  # probability of a code point that is no piece, in every language
CACHE_WORDS = 200_000
UNKNOWN_LANGUAGE = "und"


def read_vocabulary(path: str = DEFAULT_VOCABULARY) -> list[str]:
    """The lower-case text pieces of a sentencepiece model."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    ids = (i for i in range(model.get_piece_size()) if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i) or model.is_unused(i)))
    return sorted({p for p in map(model.id_to_piece, ids) if p and p == p.lower()})


class Lattice:
    """Finds the pieces among all substrings of words, by vectorised hashing."""

    def __init__(self, pieces: list[str]):
        self.missing, self.longest = len(pieces), max(map(len, pieces), default=1)
        # Piece hashes in two tables: a piece is in the first unless another has its place there.
        self.slots = [(np.zeros(1 << 20, np.uint64), np.full(1 << 20, self.missing, np.int32)) for _ in range(2)]
        hashes = {}
        for size in range(1, self.longest + 1):
            of_size = [k for k, p in enumerate(pieces) if len(p) == size]
            if of_size:
                codes = np.array([pieces[k] for k in of_size], dtype=f"U{size}").view(np.uint32).reshape(len(of_size), size)
                hashes.update(zip(of_size, self._hashes(codes, size)[:, 0].tolist(), strict=True))
        long = [p[:DENSE_PIECE] for p in pieces if len(p) > DENSE_PIECE]
        self.beginnings = np.unique(self._hashes(np.array(long, dtype=f"U{DENSE_PIECE}").view(np.uint32).reshape(len(long), DENSE_PIECE), DENSE_PIECE)[:, 0]) if long else np.zeros(0, np.uint64)
        for k, h in hashes.items():
            for (keys, numbers), shift in zip(self.slots, (44, 20), strict=True):
                at = (h >> shift) & ((1 << 20) - 1)
                if numbers[at] == self.missing:
                    keys[at], numbers[at] = h, k
                    break
            else:
                raise ValueError("the vocabulary does not fit its hash tables")

    @staticmethod
    def _hashes(codes: np.ndarray, size: int) -> np.ndarray:
        """Hashes of the substrings of one size at all positions."""
        n = codes.shape[1] - size + 1
        h = np.full((len(codes), n), size, dtype=np.uint64)
        for j in range(size):
            h = (h ^ codes[:, j : j + n]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        return h

    def of(self, words: list[str]):
        """Words by length, with the piece of each substring: (numbers of the words, length, ids[size - 1][word, start])."""
        by_length: dict[int, list[int]] = {}
        for k, w in enumerate(words):
            by_length.setdefault(len(w), []).append(k)
        for n, where in by_length.items():
            for at in range(0, len(where), 8192):
                part = where[at : at + 8192]
                codes = np.array([words[k] for k in part], dtype=f"U{n}").view(np.uint32).reshape(len(part), n).astype(np.uint64)
                yield part, n, self.pieces_in(codes)

    def pieces_in(self, codes: np.ndarray) -> list[np.ndarray]:
        """ids[size - 1][row, start] of rows of code points; sizes without a piece at any place at the end are left out."""
        n, ids = codes.shape[1], []
        for size in range(1, min(n, DENSE_PIECE, self.longest) + 1):
            h = self._hashes(codes, size)
            ids.append(self._found(h, self.missing + (size == 1)))
        if n <= DENSE_PIECE or not len(self.beginnings):
            return ids
        row, start = np.nonzero(np.isin(h, self.beginnings))
        for size in range(DENSE_PIECE + 1, min(n, self.longest) + 1):
            inside = start + size <= n
            row, start = row[inside], start[inside]
            if not len(row):
                break
            spelled = codes[row[:, None], start[:, None] + np.arange(size)]
            found = np.full((len(codes), n - size + 1), self.missing, dtype=np.int32)
            found[row, start] = self._found(self._hashes(spelled, size)[:, 0], self.missing)
            ids.append(found)
        return ids

    def _found(self, h: np.ndarray, otherwise: int) -> np.ndarray:
        found, low = np.full(h.shape, otherwise, dtype=np.int32), np.uint64((1 << 20) - 1)
        for (keys, numbers), shift in zip(self.slots, (44, 20), strict=True):
            slot = ((h >> np.uint64(shift)) & low).astype(np.int64)
            same = keys[slot] == h
            found[same] = numbers[slot[same]]
        return found


def forward(ids: list[np.ndarray], n: int, table: np.ndarray) -> np.ndarray:
    """The log of each word's total probability over all of its segmentations, in each language.

    table[piece] holds the probabilities by language; the last two rows are of no piece and of an unknown
    code point. The sums are rescaled now and then, so that long words do not underflow.
    """
    shape, missing, longest = (len(ids[0]), table.shape[1]), len(table) - 2, len(ids)
    sums, log_scale = [np.ones(shape)], np.zeros(shape)
    for j in range(1, n + 1):
        total = sums[j - 1] * table[ids[0][:, j - 1]]
        for size in range(2, min(j, longest) + 1):
            piece = ids[size - 1][:, j - size]
            rows = np.flatnonzero(piece != missing)  # most substrings are no piece
            if len(rows):
                total[rows] += sums[j - size][rows] * table[piece[rows]]
        sums.append(total)
        if j % 12 == 0 and j < n:
            for t in range(max(0, j - longest), j):
                sums[t] = sums[t] / total
            log_scale += np.log(total)
            sums[j] = np.ones(shape)
    return np.log(sums[n]) + log_scale


def _block_maps(ids: list[np.ndarray], first: int, blocks: int, longest: int, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """What BLOCK code points do to the last `longest` sums before them, for consecutive blocks from `first`.

    Returns (maps, log scale): maps[block, language, new, old], by the distance from the end.
    """
    missing, width = len(table) - 2, table.shape[1]
    begin = first + BLOCK * np.arange(blocks)
    # sums[t]: the sum up to t code points into the block (t <= 0: one of the sums before it), by (block, old, language)
    sums = {-d: np.zeros((blocks, longest, width)) for d in range(longest)}
    for d in range(longest):
        sums[-d][:, d] = 1.0
    log_scale = np.zeros((blocks, width))
    for j in range(1, BLOCK + 1):
        total = np.zeros((blocks, longest, width))
        for size in range(1, len(ids) + 1):
            start = begin + j - size
            ok = np.flatnonzero(start >= 0)
            piece = ids[size - 1][0, start[ok]]
            rows = ok if size == 1 else ok[piece != missing]
            if len(rows):
                total[rows] += sums[j - size][rows] * table[piece if size == 1 else piece[piece != missing]][:, None, :]
        sums[j] = total
        sums.pop(j - longest, None)
        if j % 8 == 0:
            top = np.maximum(np.max([sums[t].max(axis=1) for t in sums], axis=0), 1e-300)
            for t in sums:
                sums[t] = sums[t] / top[:, None, :]
            log_scale += np.log(top)
    return np.stack([sums[BLOCK - d] for d in range(longest)], axis=1).transpose(0, 3, 1, 2), log_scale


def forward_long(run: str, lattice: Lattice, table: np.ndarray) -> np.ndarray:
    """forward() of one unbroken run of any length: block maps side by side, then their product in order."""
    longest, width = lattice.longest, table.shape[1]
    state, log_total = np.zeros((width, longest)), np.zeros(width)
    state[:, 0] = 1.0  # nothing yet
    whole = len(run) // BLOCK * BLOCK
    for at in range(0, whole, BLOCK * BLOCKS):
        end, back = min(at + BLOCK * BLOCKS, whole), max(0, at - longest)
        ids = lattice.pieces_in(np.array([run[back:end]]).view(np.uint32).reshape(1, -1).astype(np.uint64))
        maps, scale = _block_maps(ids, at - back, (end - at) // BLOCK, longest, table)
        for one, log_scale in zip(maps, scale, strict=True):
            state = np.einsum("lno,lo->ln", one, state)
            top = np.maximum(state.max(axis=1), 1e-300)
            state, log_total = state / top[:, None], log_total + np.log(top) + log_scale
    back = max(0, whole - longest + 1)
    if whole < len(run):
        ids = lattice.pieces_in(np.array([run[back:]]).view(np.uint32).reshape(1, -1).astype(np.uint64))
        missing = len(table) - 2
        sums = list(state.T[: whole - back + 1][::-1])  # by place from `back`
        for j in range(len(sums), len(run) - back + 1):
            total = np.zeros(width)
            for size in range(1, min(j, len(ids)) + 1):
                piece = ids[size - 1][0, j - size]
                if piece != missing:
                    total = total + sums[j - size] * table[piece]
            sums.append(total)
            if j % 8 == 0:
                top = np.maximum(total, 1e-300)
                sums = [x / top for x in sums]
                log_total = log_total + np.log(top)
        return np.log(sums[-1]) + log_total
    return np.log(state[:, 0]) + log_total


@dataclass
class LanguageModel:
    languages: list[str]
    pieces: list[str]
    table: np.ndarray  # (pieces + 2, languages)


def _with_specials(probabilities: np.ndarray) -> np.ndarray:
    return np.vstack([probabilities, np.zeros(probabilities.shape[1]), np.full(probabilities.shape[1], UNKNOWN)])


def fit_from_counts(counts: dict[str, Counter], pieces: list[str], rounds: int = 2, smoothing: float = 0.02) -> LanguageModel:
    """Expectation maximisation of the piece probabilities, from the word counts of each language."""
    languages = sorted(counts)
    lattice = Lattice(pieces)
    missing = len(pieces)
    out = np.zeros((missing, len(languages)))
    for k, language in enumerate(languages):
        runs: Counter = Counter()
        for w, n in counts[language].items():
            for i in range(0, len(w), FIT_RUN):
                runs[w[i : i + FIT_RUN]] += n
        words = list(runs)
        weight = np.array([runs[w] for w in words], dtype=float)
        cells = list(lattice.of(words))
        # All pieces equally likely to begin with, long ones no less than a run of short ones.
        p = np.full((missing, 1), 1.0 / missing)
        for _ in range(rounds):
            table = _with_specials(p)
            expected = np.zeros(missing + 2)
            for part, n, ids in cells:
                back = [np.zeros((len(part), 1)) for _ in range(n)] + [np.ones((len(part), 1))]
                front = [np.ones((len(part), 1))]
                for j in range(1, n + 1):
                    front.append(sum(front[j - s] * table[ids[s - 1][:, j - s]] for s in range(1, min(j, len(ids)) + 1)))
                for i in range(n - 1, -1, -1):
                    back[i] = sum(back[i + s] * table[ids[s - 1][:, i]] for s in range(1, min(n - i, len(ids)) + 1))
                unit = weight[part][:, None] / front[n]
                for i in range(n):
                    for s in range(1, min(n - i, len(ids)) + 1):
                        which = ids[s - 1][:, i]
                        expected += np.bincount(which, weights=(unit * front[i] * table[which] * back[i + s])[:, 0], minlength=missing + 2)
            p = ((expected[:missing] + smoothing) / (expected[:missing].sum() + smoothing * missing))[:, None]
        out[:, k] = p[:, 0]
    return LanguageModel(languages, pieces, _with_specials(out))


def fit(docs: DataFrame, vocabulary: str = DEFAULT_VOCABULARY, sample_per_language: int = 300, rounds: int = 2) -> LanguageModel:
    """Fit on a hash-chosen sample of about `sample_per_language` training documents of each language.

    The sample is the documented bound of the classifier's training set: it depends on doc_id alone, takes
    whole texts, and leaves out held-out rows and rows without text or language.
    """
    known = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    sizes = {r["lang"]: r["n"] for r in known.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    vocabulary_pieces = read_vocabulary(vocabulary)
    if not sizes:
        return LanguageModel([], vocabulary_pieces, np.zeros((len(vocabulary_pieces) + 2, 0)))
    draw = F.pmod(F.xxhash64("doc_id", F.lit("langid-sample")), F.lit(1_000_000))
    rate = F.create_map(*(x for k, n in sizes.items() for x in (F.lit(k), F.lit(math.ceil(1_000_000 * min(1.0, sample_per_language / n))))))
    sample = known.where(draw < F.element_at(rate, F.col("lang")))

    def words(batch: pa.RecordBatch) -> list:
        codes, offsets, unique = numbered_words(batch.column("text"), lower=True)
        found: Counter = Counter()
        for lang, a, b in zip(batch.column("lang").to_pylist(), offsets, offsets[1:], strict=False):
            found.update((lang, c) for c in codes[a:b].tolist())
        return [[k for k, _ in found], [WORD_START + unique[c] for _, c in found], list(found.values())]

    counted = map_arrow(sample, ["text", "lang"], words, "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    counts: dict[str, Counter] = {}
    for r in counted.collect():
        counts.setdefault(r["lang"], Counter())[r["word"]] = r["n"]
    return fit_from_counts(counts, vocabulary_pieces, rounds)


class Scorer:
    """Scores whole texts with a model; remembers the words that it has scored, up to a fixed number."""

    def __init__(self, model: LanguageModel):
        self.model, self.lattice = model, Lattice(model.pieces)
        self.known: dict[str, int] = {}
        self.scores = np.zeros((CACHE_WORDS, len(model.languages)))

    def of_words(self, words: list[str]) -> np.ndarray:
        """Log probability of each word (with the mark of its start) in each language; words of any length."""
        out = np.zeros((len(words), len(self.model.languages)))
        short = [k for k, w in enumerate(words) if len(w) <= BLOCK]
        place = np.array(short, dtype=np.int64)
        for part, n, ids in self.lattice.of([words[k] for k in short]):
            out[place[part]] = forward(ids, n, self.model.table)
        for k, w in enumerate(words):
            if len(w) > BLOCK:
                out[k] = forward_long(w, self.lattice, self.model.table)
        return out

    def lookup(self, words: list[str]) -> np.ndarray:
        """The same for lower-case words without the mark, from memory where they are known."""
        new = [w for w in words if w not in self.known]
        if len(self.known) + len(new) > CACHE_WORDS:
            self.known.clear()
            new = words
        if len(new) > CACHE_WORDS:
            return self.of_words([WORD_START + w for w in words])
        if new:
            at = len(self.known)
            self.scores[at : at + len(new)] = self.of_words([WORD_START + w for w in new])
            self.known.update(zip(new, range(at, at + len(new)), strict=True))
        return self.scores[np.fromiter(map(self.known.__getitem__, words), np.int64, len(words))]

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        """Language and score of each text."""
        codes, offsets, words = numbered_words(texts, lower=True)
        n = np.diff(offsets)
        if not self.model.languages:
            return [UNKNOWN_LANGUAGE] * len(n), np.zeros(len(n))
        lettered = sums_by_text(np.array([any(map(str.isalpha, w)) for w in words] or [False])[codes].astype(np.int64), offsets) > 0
        total = sums_by_text(self.lookup(words)[codes] if len(codes) else np.zeros((0, len(self.model.languages))), offsets)
        # The evidence is tempered, as the words of a text are not independent of each other.
        odds = np.exp((total - total.max(axis=1, keepdims=True)) / np.maximum(1.0, n / 8)[:, None])
        best = total.argmax(axis=1)
        score = np.where(lettered, odds[np.arange(len(n)), best] / odds.sum(axis=1), 0.0)
        return [self.model.languages[k] if ok else UNKNOWN_LANGUAGE for k, ok in zip(best.tolist(), lettered.tolist(), strict=True)], score


def scorer_of(shared) -> Scorer:
    """One scorer for each Python worker and model."""
    global _SCORER
    key = shared.value.__class__, id(shared.value)
    if _SCORER is None or _SCORER[0] != key:
        _SCORER = key, Scorer(shared.value), shared.value
    return _SCORER[1]


_SCORER = None


def identify(docs: DataFrame, model: LanguageModel, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row for each row of docs: the kept columns, lang_pred and score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = [f for f in docs.schema.fields if f.name in keep]

    def work(batch: pa.RecordBatch) -> list:
        language, score = scorer_of(shared).predict(batch.column("text"))
        return [*(batch.column(f.name) for f in kept), language, score]

    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in kept), "lang_pred string, score double"])
    return map_arrow(docs, [*(f.name for f in kept), "text"], work, schema)


def confident(docs: DataFrame, model: LanguageModel, least: float = 0.4) -> DataFrame:
    """The rows of docs whose language is known: not `und`, and with a score of `least` at the least.

    All columns pass through unchanged, and no row moves to another partition.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("boolean")
    def known(texts: pa.Array) -> pa.Array:
        out = []
        for piece in pieces(pa.RecordBatch.from_arrays([texts], names=["text"]), 0):
            language, score = scorer_of(shared).predict(piece.column(0))
            out.extend((np.array(language, dtype=object) != UNKNOWN_LANGUAGE) & (score >= least))
        return pa.array(out, type=pa.bool_())

    return docs.where(known(F.col("text")))
