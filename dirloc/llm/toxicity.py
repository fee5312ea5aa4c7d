"""Toxic spans by a linear-chain conditional random field over words, with two tags.

Labels are of documents, so the tags of the training words are derived from them: in a toxic document a word is
tagged toxic if its occurrences lean to toxic documents beyond chance, by a likelihood-ratio test over all words. One
occurrence counts for each different word before it, so copies of a document count once. The field has a weight for
each frequent word, hashed prefix and suffix, for symbols and capitals, and for each change of tag; it is fitted by
gradient ascent on the likelihood of tag sequences that together are the whole texts. Forward and backward messages give each word's probability
of the toxic tag; their maximum and their sum go through a logistic curve to the document's score.

Defined results: a null or empty text has no words: its log odds are -10 and its sum is 0; very long texts count whole;
without toxic and other documents among the labelled rows every score is the share of label 1 (0 without labels); words
that lean to neither side are not toxic; repeated rows score alike, each with its row; an empty table gives an empty
result; only id and text are read, so further columns, whatever their names, do not matter; ids are whole numbers
(others fail in the cast); a null id is kept.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common

#: At most so many labelled rows are learned from, whole. A longer text is several training sequences of so many words.
SAMPLE_ROWS, SEQUENCE = 3000, 128
AFFIXES = 1 << 12
ROUNDS, RATE, RIDGE = 24, 0.5, 0.12
#: Training ends when probabilities change by less on average.
SETTLED = 2e-5
#: Words whose weight a task keeps at hand.
CACHE = 300_000
_EDGE = re.compile(r"^\W+|\W+$")
_WORD = re.compile(r"[^\x20\x09-\x0D]+")


@dataclass
class Model:
    words: dict[str, int] | None
    weights: np.ndarray | None
    change: np.ndarray | None  # log weights of tag changes: [from, to]
    curve: np.ndarray | None
    prior: float

    def features(self, raw: str) -> list[int]:
        w = _EDGE.sub("", raw).lower()
        n = len(self.words)
        out = [self.words.get(w, 0), n + zlib.crc32(w[:3].encode()) % AFFIXES, n + AFFIXES + zlib.crc32(w[-3:].encode()) % AFFIXES]
        flags = n + 2 * AFFIXES
        return out + [flags + (2 if raw.isupper() else 1 if w != raw.lower() else 0)]

    def size(self) -> int:
        return len(self.words) + 2 * AFFIXES + 3


@dataclass
class Coded:
    """Texts as numbers of their words, end to end."""

    raw: list[str]  # different words as they stand
    clean: list[str]  # different words in lower case without signs at their ends
    clean_of: np.ndarray  # of each raw word
    flat: np.ndarray  # raw words of all texts
    lengths: np.ndarray

    @staticmethod
    def of(texts: list[str]) -> Coded:
        known: dict[bytes, int] = {}
        parts = [np.fromiter((known.setdefault(w, len(known)) for w in t.encode().split()), np.int32) for t in texts]
        raw = [w.decode() for w in known]
        names: dict[str, int] = {}
        clean_of = np.fromiter((names.setdefault(_EDGE.sub("", w).lower(), len(names)) for w in raw), np.int64, len(raw))
        return Coded(raw, list(names), clean_of, np.concatenate(parts) if parts else np.zeros(0, np.int32), np.array([len(p) for p in parts], np.int64))


def _lean(coded: Coded, y: np.ndarray) -> np.ndarray:
    """Which clean words lean to toxic documents beyond chance."""
    n = len(coded.clean)
    word, of = coded.clean_of[coded.flat], np.repeat(y, coded.lengths)
    before = np.concatenate([[n], word[:-1]])[: len(word)]
    before[(np.cumsum(coded.lengths) - coded.lengths)[coded.lengths > 0]] = n  # nothing stands before a text's first word
    count = [np.bincount(np.unique(before[of == k] * n + word[of == k]) % n, minlength=n) for k in (0, 1)]
    total = [int(c.sum()) for c in count]
    p = total[1] / max(1, sum(total))
    least = 2 * math.log(max(2, np.count_nonzero(count[1]))) + 4
    k, other = count[1].astype(float), count[0].astype(float)
    share = k / np.maximum(1, k + other)
    with np.errstate(divide="ignore", invalid="ignore"):
        g = 2 * (k * np.log(share / p) + np.where(other > 0, other * np.log((1 - share) / (1 - p)), 0))
    found = (k > 0) & (share > max(0.5, p)) & (np.nan_to_num(g) > least)
    if "" in coded.clean:
        found[coded.clean.index("")] = False
    return found


class Steps:
    """The words of texts put in the order of their steps: all first words, all second ones; the longest text first."""

    def __init__(self, lengths: np.ndarray):
        order = np.argsort(-lengths, kind="stable")
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        alive = len(lengths) - np.cumsum(np.bincount(lengths, minlength=lengths.max() + 1))[:-1]  # texts longer than t
        self.start = np.concatenate([[0], np.cumsum(alive)])
        doc = np.repeat(np.arange(len(lengths)), lengths)
        t = np.arange(len(doc)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        #: Where each word stands.
        self.at = self.start[t] + rank[doc]
        #: For all words but first ones, where the word before stands.
        n = np.diff(self.start)[1:]
        self.before = np.arange(self.start[1], len(doc)) - np.repeat(np.diff(self.start)[:-1], n)

    def messages(self, x: np.ndarray, change: np.ndarray) -> np.ndarray:
        """Log odds of the toxic tag at each word, from its log weight there, both in this order."""
        forward, backward = np.empty(len(x)), np.zeros(len(x))
        (c00, c01), (c10, c11) = np.exp(change)
        at = list(zip(self.start[:-1].tolist(), self.start[1:].tolist(), strict=True))
        forward[: self.start[1]] = x[: self.start[1]]
        for (p, _), (a, b) in zip(at, at[1:], strict=False):
            r = np.exp(np.clip(forward[p : p + b - a], -60, 60))
            forward[a:b] = x[a:b] + np.log((c01 + c11 * r) / (c00 + c10 * r))
        for (p, _), (a, b) in zip(at[-2::-1], at[:0:-1], strict=True):
            r = np.exp(np.clip(x[a:b] + backward[a:b], -60, 60))
            backward[p : p + b - a] = np.log((c10 + c11 * r) / (c00 + c01 * r))
        return forward + backward


def messages(e: np.ndarray, lengths: np.ndarray, change: np.ndarray) -> np.ndarray:
    """Log odds of the toxic tag at each word; `e`: its log weight there, of texts end to end."""
    if not len(e):
        return e
    steps = Steps(lengths)
    x = np.empty(len(e))
    x[steps.at] = e
    return steps.messages(x, change)[steps.at]


def _sequences(lengths: np.ndarray) -> np.ndarray:
    """Lengths of training sequences that texts of such lengths make, end to end."""
    out = [np.append(np.full(n // SEQUENCE, SEQUENCE), n % SEQUENCE) for n in lengths.tolist()]
    return np.concatenate([o[o > 0] for o in out]) if out else np.zeros(0, np.int64)


def _fit_field(model: Model, f: np.ndarray, flat: np.ndarray, lengths: np.ndarray, y: np.ndarray) -> None:
    """Gradient ascent on the likelihood of the tag sequences. `f`: the features of each different word."""
    steps = Steps(lengths)
    word, tag = np.empty_like(flat), np.empty_like(y)
    word[steps.at], tag[steps.at] = flat, y
    first = steps.start[1]
    w, change = np.zeros(model.size()), np.zeros((2, 2))
    w[0] = -1.0
    squares, squares_c = np.full(len(w), 1e-8), np.full((2, 2), 1e-8)
    seen = np.bincount(2 * tag[steps.before] + tag[first:], minlength=4).reshape(2, 2)
    last = np.zeros(len(y))
    for _ in range(ROUNDS):
        p = common.sigmoid(steps.messages(w[f].sum(1)[word], change))
        if np.abs(p - last).mean() < SETTLED:
            break
        last = p
        by_word = np.bincount(word, tag - p, len(f)) / len(lengths)
        g = -RIDGE / len(lengths) * w
        for k in range(f.shape[1]):
            g += np.bincount(f[:, k], by_word, len(w))
        squares += g * g
        w += RATE * g / np.sqrt(squares)
        # changes of tag: expected from the tags' probabilities side by side
        a, b = p[steps.before], p[first:]
        ab = a * b
        joint = np.array([[1 - a - b + ab, b - ab], [a - ab, ab]]) * np.exp(change)[:, :, None]
        expected = (joint / joint.sum((0, 1))).sum(2)
        gc = (seen - expected - RIDGE * change) / len(lengths)
        squares_c += gc * gc
        change += RATE * gc / np.sqrt(squares_c)
    model.weights, model.change = w, change - change[0, 0]


def summary(logits: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """For each text: the greatest log odds (at least -10, at most 10), log of 1 + expected toxic words."""
    top, expected = np.full(len(lengths), -10.0), np.zeros(len(lengths))
    full = lengths > 0
    if full.any():
        at = (np.cumsum(lengths) - lengths)[full]
        top[full] = np.clip(np.maximum.reduceat(logits, at), -10, 10)
        expected[full] = np.add.reduceat(common.sigmoid(logits), at)
    return np.column_stack([top, np.log1p(expected)])


def fit(rows: list[tuple[str, int]]) -> Model:
    y = np.array([r[1] for r in rows], int)
    prior = float(y.mean()) if len(y) else 0.0
    coded = Coded.of([t for t, _ in rows])
    toxic = _lean(coded, y) if 0 < prior < 1 and len(coded.flat) else np.zeros(0, bool)
    if not toxic.any():
        return Model(None, None, None, None, prior)
    n = len(coded.clean)
    word, doc = coded.clean_of[coded.flat], np.repeat(np.arange(len(y)), coded.lengths)
    often = np.bincount(np.unique(doc * n + word) % n, minlength=n) >= 20
    model = Model({w: i + 1 for i, w in enumerate(sorted(coded.clean[k] for k in np.flatnonzero(toxic | often)))} | {"\0": 0}, None, None, None, prior)
    f = np.array([model.features(w) for w in coded.raw], np.int32)
    tags = (toxic[word] & (y[doc] == 1)).astype(int)
    _fit_field(model, f, coded.flat, _sequences(coded.lengths), tags)
    e = model.weights[f].sum(1)[coded.flat]
    x = summary(messages(e, coded.lengths, model.change), coded.lengths)
    model.curve = common.logistic(x, y.astype(float))
    return model


def score(docs: DataFrame, model: Model, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, score, and spans of every document: of each run of likely toxic words the first word and the one after
    the last, the offsets in the text (code points) where it begins and stops, and its greatest probability."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    kind = pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64()), ("begin", pa.int64()), ("stop", pa.int64()), ("p", pa.float64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        cache: dict[bytes, float] = {}
        for batch in common.pieces(batches, 1):
            n = batch.num_rows
            if m.weights is None:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.full(n, m.prior)), pa.array([[]] * n, kind)], names=["doc_id", "score", "spans"])
                continue
            lengths, e, texts = np.zeros(n, np.int64), [], common.utf8(batch.column(1))
            for i, t in enumerate(texts):
                ws = t.split()
                lengths[i] = len(ws)
                for w in ws:
                    if w not in cache:
                        if len(cache) >= CACHE:
                            cache.clear()
                        cache[w] = float(m.weights[m.features(w.decode())].sum())
                    e.append(cache[w])
            logits = messages(np.array(e), lengths, m.change)
            s = common.sigmoid(np.column_stack([summary(logits, lengths), np.ones(n)]) @ m.curve)
            spans: list[list[dict]] = [[] for _ in range(n)]
            starts = np.cumsum(lengths) - lengths
            for k in np.flatnonzero(logits > 0):
                d = int(np.searchsorted(starts, k, "right") - 1)
                at, p = int(k - starts[d]), float(common.sigmoid(logits[k]))
                if spans[d] and spans[d][-1]["end"] == at:
                    spans[d][-1] |= {"end": at + 1, "p": max(p, spans[d][-1]["p"])}
                else:
                    spans[d].append({"first": at, "end": at + 1, "p": p})
            for d in [d for d in range(n) if spans[d]]:
                places = [m.span() for m in _WORD.finditer(texts[d].decode())]
                for x in spans[d]:
                    x |= {"begin": places[x["first"]][0], "stop": places[x["end"] - 1][1]}
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array(spans, kind)], names=["doc_id", "score", "spans"])

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, "doc_id long, score double, spans array<struct<first: long, end: long, begin: long, stop: long, p: double>>")


def judge(docs: DataFrame, labels: DataFrame, *, modulus: int = 4, held: int = 2, threshold: float = 0.3, rows: int = SAMPLE_ROWS) -> DataFrame:
    """Learns from labelled rows outside the held-out remainder, scores all: doc_id, held_out, score, predicted, spans."""
    model = fit(common.labelled_sample(docs, labels, "toxic", modulus, held, rows))
    return score(docs, model).select("doc_id", (common.remainder("doc_id", modulus) == held).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "spans")
