"""Language of a text: sparse multinomial logistic regression on TF-IDF of character n-grams.

N-grams of one to three characters are taken within words of letters, with marks at a word's ends, and hashed. A
document's feature is an n-gram's share of the document times its inverse document frequency. Weights come from
follow-the-regularised-leader with an elastic-net penalty, which leaves most of them zero; a temperature fitted to
texts that the weights have not seen calibrates the probabilities. The score is linear in the words of a text, so a
task keeps the sums of words that it has met.

Defined results: null texts and texts without a letter (Unicode category L) are `und` with score 0; without any learned
language every text is `und`; very long texts count whole; ties go to the language that sorts first; documents without
a language teach nothing; repeated rows are predicted alike, each with its row; an empty table gives an empty result;
only id, text and lang are read, so further columns, whatever their names, do not matter; ids are whole numbers (others
fail in the cast); a null id is kept.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common
from dirloc.plans.lineage import cut

#: About so many documents are learned from, whole, in equal parts of the languages; at least about one of each.
SAMPLE_ROWS = 4000
#: Counts of so many languages are broadcast; those of more are joined by shuffle.
BROADCAST_LANGUAGES = 100_000
BUCKETS = 1 << 15
ALPHA, BETA, L1, L2, EPOCHS, SCALE = 0.3, 1.0, 2e-4, 1e-4, 3, 20.0
CACHE = 300_000
_LETTERS = regex.compile(r"\p{L}+")
_SIGNS = ".,;:!?\"'()"


class _Buckets(dict):
    """The bucket of each n-gram met so far; emptied when there are too many."""

    def __missing__(self, gram: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        self[gram] = zlib.crc32(gram.encode()) % BUCKETS
        return self[gram]


_bucket = _Buckets()


def grams(word: str) -> list[int]:
    w = f"\2{word}\3"
    n = len(w)
    return list(map(_bucket.__getitem__, [*w, *[w[i : i + 2] for i in range(n - 1)], *[w[i : i + 3] for i in range(n - 2)]]))


def letters(word: str) -> list[str]:
    """The runs of letters of a word in lower case."""
    w = word.strip(_SIGNS)
    return [w] if w.isalpha() else _LETTERS.findall(w)


def _sparse(text: str, memo: dict[str, list[int]]) -> tuple[np.ndarray, np.ndarray]:
    c: Counter[int] = Counter()
    for w in _LETTERS.findall(text.lower()):
        c.update(memo[w] if w in memo else memo.setdefault(w, grams(w)))
    n = sum(c.values())
    return np.fromiter(c.keys(), np.int64, len(c)), np.fromiter(c.values(), float, len(c)) / max(1, n)


@dataclass
class Model:
    languages: list[str]
    weights: np.ndarray  # of an n-gram's share: weight times inverse document frequency times SCALE
    bias: np.ndarray
    temperature: float


class Sums:
    """Sums of the weights of texts' n-grams; a task keeps those of words that it has met, up to a bound.

    Words that differ in case or signs share them. What a batch has not met yet is summed at once.
    """

    def __init__(self, weights: np.ndarray):
        self.weights = np.column_stack([weights, np.ones(len(weights))])  # the last column counts
        self._empty()

    def _empty(self) -> None:
        self.rows: dict[bytes, int] = {}  # of words as they stand
        self.keys: dict[str, int] = {"": 0}  # of their letters
        self.table = np.zeros((1, self.weights.shape[1]))

    def _add(self, words: set[bytes]) -> None:
        flat, starts, n = [], [], len(self.table)
        for w in words:
            parts = letters(w.decode().lower())
            key = parts[0] if len(parts) == 1 else " ".join(parts)
            row = self.keys.get(key)
            if row is None:
                row = self.keys[key] = n + len(starts)
                starts.append(len(flat))
                for p in parts:
                    flat += grams(p)
            self.rows[w] = row
        if starts:
            self.table = np.concatenate([self.table, np.add.reduceat(self.weights[flat], starts)])

    def of(self, texts: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
        """Of each text the sums, and how many n-grams it has."""
        if len(self.rows) > CACHE:
            self._empty()
        words = [w for t in texts for w in t]
        at = list(map(self.rows.get, words))
        if None in at:
            self._add({w for w, i in zip(words, at, strict=True) if i is None})
            at = list(map(self.rows.__getitem__, words))
        lengths = np.fromiter(map(len, texts), np.int64, len(texts))
        out = np.zeros((len(texts), self.table.shape[1]))
        some = np.flatnonzero(lengths)
        if len(some):
            out[some] = np.add.reduceat(self.table[at], (np.cumsum(lengths) - lengths)[some])
        return out[:, :-1], out[:, -1]


def fit(rows: list[tuple[str, str]]) -> Model:
    """Four fifths of the rows, in their random order, teach the weights; the rest teaches the temperature."""
    languages = sorted({lang for _, lang in rows})
    if not languages:
        return Model([], np.zeros((BUCKETS, 0)), np.zeros(0), 1.0)
    y = np.array([languages.index(lang) for _, lang in rows])
    memo: dict[str, list[int]] = {}
    x = [_sparse(t, memo) for t, _ in rows]
    x = [(i, v) for i, v in x]
    cut = max(1, 4 * len(rows) // 5)
    df = np.zeros(BUCKETS)
    for i, _ in x[:cut]:
        df[i] += 1
    idf = np.log((1 + cut) / (1 + df)) + 1
    k = len(languages)
    z, n = np.zeros((BUCKETS + 1, k)), np.zeros((BUCKETS + 1, k))

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        return np.where(np.abs(zi) <= L1, 0, -(zi - np.sign(zi) * L1) / ((BETA + np.sqrt(n[i])) / ALPHA + L2))

    for _ in range(EPOCHS):
        for d in range(cut):
            i, v = np.append(x[d][0], BUCKETS), np.append(x[d][1] * idf[x[d][0]] * SCALE, 1.0)
            w = weights(i)
            s = v @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y[d]] -= 1
            g = v[:, None] * p
            z[i] += g - (np.sqrt(n[i] + g * g) - np.sqrt(n[i])) / ALPHA * w
            n[i] += g * g
    w = weights(np.arange(BUCKETS + 1))
    model = Model(languages, w[:-1] * idf[:, None] * SCALE, w[-1], 1.0)
    rest = range(cut, len(rows))
    if len(rest):
        s = np.array([x[d][1] @ model.weights[x[d][0]] + model.bias for d in rest])

        def loss(t: float) -> float:
            q = s * t
            q -= q.max(1, keepdims=True)
            return float(np.mean(np.log(np.exp(q).sum(1)) - q[np.arange(len(q)), y[cut:]]))

        model.temperature = 1 / min(np.geomspace(0.05, 20, 121), key=loss)
    return model


def sample(docs: DataFrame, *, modulus: int, held: int, most: int = SAMPLE_ROWS) -> list[tuple[str, str]]:
    """About `most` documents, whole: of each language a share, by the hashes of their ids, that its count gives.

    Languages are counted over all documents. A language with fewer documents than its part gives all that it has, and
    one with any gives at least one, the one with the least hash.
    """
    known = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (common.remainder("doc_id", modulus) != held))
    counts = cut(known.groupBy(F.col("lang").alias("_lang")).agg(F.count("*").alias("_n"), F.min(F.xxhash64("doc_id")).alias("_first")))
    n = max(1, counts.count())
    each = max(1, most // n)
    few = F.broadcast(counts) if n <= BROADCAST_LANGUAGES else counts
    drawn = known.select(F.col("lang").alias("_lang"), F.xxhash64("doc_id").alias("_h"), F.col("text").alias("_text")).join(few, "_lang")
    drawn = drawn.where((F.pmod("_h", F.lit(1 << 20)) * F.col("_n") < F.lit((1 << 20) * each)) | (F.col("_h") == F.col("_first")))
    drawn = drawn.select("_h", F.xxhash64("_text").alias("_t"), "_text", "_lang")
    got = drawn.orderBy("_h", "_t").limit(2 * each * n).toPandas()  # repeated ids cannot add more
    return list(zip(got["_text"], got["_lang"], strict=True))


def predict(docs: DataFrame, model: Model, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, lang_pred and score of every document; every letter of a text counts."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        sums = Sums(m.weights)
        for batch in common.pieces(batches, 1):
            n = batch.num_rows
            total, grams_of = sums.of([t.split() for t in common.utf8(batch.column(1))])
            langs, scores = np.full(n, "und", object), np.zeros(n)
            some = np.flatnonzero(grams_of) if m.languages else np.zeros(0, int)
            if len(some):
                s = (total[some] / grams_of[some, None] + m.bias) / m.temperature
                p = np.exp(s - s.max(1, keepdims=True))
                best = p.argmax(1)
                langs[some] = np.array(m.languages, object)[best]
                scores[some] = p[np.arange(len(some)), best] / p.sum(1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(langs, pa.string()), pa.array(scores)], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double")


def judge(docs: DataFrame, *, modulus: int = 3, held: int = 1, most: int = SAMPLE_ROWS) -> DataFrame:
    """Learns from documents outside the held-out remainder, predicts all: doc_id, held_out, lang_pred, score."""
    model = fit(sample(docs, modulus=modulus, held=held, most=most))
    return predict(docs, model).select("doc_id", (common.remainder("doc_id", modulus) == held).alias("held_out"), "lang_pred", "score")
