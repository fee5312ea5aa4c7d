"""Removing passages that repeat across documents, by suffix automata of reference shards.

A window is 50 words in a row; a word goes if a window that covers it also starts in a document with a smaller id. An
automaton of all documents fits nowhere, so the windows are dealt into shards: a window's shard is the least hash
among its runs of 8 words, which equal windows share. Windows in a row mostly have one shard, and form a segment.

1. Every document's segments, without their words, are counted by shard. Shards of one document go.
2. The words of the other segments are sent to their shards. There, in the order of ids, each segment is run through
   the automaton of those before it: the match length at each word tells where a window ends that was seen before, and
   the state tells the least id that has it. A segment with a window that is new is added.
3. A shard of very many segments (boilerplate in ever different surroundings) would fill its automaton with the
   surroundings. There, windows are first counted by hash, segments are trimmed to windows that two documents have,
   equal trimmed segments become one with the least id, and what the automaton tells is joined back to all of them.
   Hashes only spare the automaton windows that are in one document; whether a window repeats it decides by its words.
4. What goes is joined with the documents.

Memory is bounded by a document and by a shard's different repeated windows. No pairs of documents are made.

Defined results: null and blank texts have no words; texts shorter than a window keep all; very long texts are taken
whole; rows that share an id do not take words from each other, and equal rows lose the same words; rows with a null id
lose nothing and count for nothing; an empty table gives an empty result; further columns, whatever their names, travel
in a struct and come back as they were; ids are whole numbers (others fail in the cast).
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common
from dirloc.plans import joins
from dirloc.plans.lineage import cut, lean, stage

WINDOW, RUN = 50, 8
#: A shard of more segments has its windows counted first.
CROWD = 1000
CACHE = 60_000
_MULTIPLIER = 0x9E3779B97F4A7C15
_INVERSE = pow(_MULTIPLIER, -1, 1 << 64)
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")


class Hasher:
    """Rolling hashes of the words of a text; words' own hashes are kept up to a bound."""

    def __init__(self):
        self.known: dict[bytes, int] = {}

    def values(self, words: list[bytes]) -> np.ndarray:
        known = self.known
        for w in words:
            if w not in known:
                if len(known) >= CACHE:
                    known.clear()
                    return np.fromiter((xxhash.xxh3_64_intdigest(x) for x in words), np.uint64, len(words))
                known[w] = xxhash.xxh3_64_intdigest(w)
        return np.fromiter(map(known.__getitem__, words), np.uint64, len(words))

    @staticmethod
    def rolling(v: np.ndarray, n: int) -> np.ndarray:
        """A hash of every `n` values in a row."""
        powers = np.full(len(v), _MULTIPLIER, np.uint64)
        back = np.full(len(v), _INVERSE, np.uint64)
        powers[0] = back[0] = 1
        powers, back = np.cumprod(powers, dtype=np.uint64), np.cumprod(back, dtype=np.uint64)
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(v * powers, dtype=np.uint64)])
        h = (sums[n:] - sums[:-n]) * back[: len(v) - n + 1]
        h ^= h >> np.uint64(32)
        h *= np.uint64(0xD6E8FEB86659FD93)
        return h ^ (h >> np.uint64(29))


def least(h: np.ndarray, n: int) -> np.ndarray:
    """The least of every `n` values in a row: of a block's end and the next block's beginning."""
    blocks = -(-len(h) // n)
    padded = np.full(blocks * n, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(h)] = h
    grid = padded.reshape(blocks, n)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    m = len(h) - n + 1
    return np.minimum(behind[:m], ahead[n - 1 : n - 1 + m])


def segments(v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Shard, first window and number of windows of each segment."""
    if len(v) < WINDOW:
        return (np.zeros(0, np.uint64), *[np.zeros(0, np.int64)] * 2)
    shard = least(Hasher.rolling(v, RUN), WINDOW - RUN + 1)
    first = np.concatenate([[0], np.flatnonzero(np.diff(shard)) + 1])
    return shard[first], first, np.diff(np.concatenate([first, [len(shard)]]))


class Automaton:
    """A suffix automaton of word sequences; a state knows the first document that had its sequences."""

    def __init__(self):
        self.length, self.link, self.next, self.doc = [0], [-1], [{}], [None]

    def _copy(self, p: int, w: bytes, q: int) -> int:
        """A state for the sequences of `q` that end the shorter way through `p`."""
        new = len(self.length)
        self.length.append(self.length[p] + 1)
        self.link.append(self.link[q])
        self.next.append(self.next[q].copy())
        self.doc.append(self.doc[q])
        self.link[q] = new
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = new
            p = self.link[p]
        return new

    def add(self, words: list[bytes], doc: int) -> None:
        length, link, nexts = self.length, self.link, self.next
        last = 0
        for w in words:
            q = nexts[last].get(w)
            if q is not None:
                last = q if length[q] == length[last] + 1 else self._copy(last, w, q)
                continue
            new = len(length)
            length.append(length[last] + 1)
            link.append(0)
            nexts.append({})
            self.doc.append(doc)
            p = last
            while p >= 0 and w not in nexts[p]:
                nexts[p][w] = new
                p = link[p]
            if p >= 0:
                q = nexts[p][w]
                link[new] = q if length[q] == length[p] + 1 else self._copy(p, w, q)
            last = new

    def match(self, words: list[bytes], window: int) -> list[int | None]:
        """For each window, the first document that had it, or None."""
        length, link, nexts, doc = self.length, self.link, self.next, self.doc
        out: list[int | None] = []
        state = matched = 0
        for i, w in enumerate(words):
            while True:
                to = nexts[state].get(w)
                if to is not None:
                    state, matched = to, matched + 1
                    break
                if not state:
                    matched = 0
                    break
                state = link[state]
                matched = length[state]
            if matched >= window:
                matched = window
                while length[link[state]] >= window:
                    state = link[state]
            if i >= window - 1:
                out.append(doc[state] if matched >= window else None)
        return out


def _anchors(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for batch in common.pieces(batches, 2):
            found = [segments(hasher.values(t.split())) for t in common.utf8(batch.column(2))]
            n = [len(f[0]) for f in found]
            if sum(n):
                shard, first, windows = (np.concatenate([f[k] for f in found]) for k in range(3))
                at = pa.array(np.repeat(np.arange(batch.num_rows), n))
                yield pa.RecordBatch.from_arrays([pa.array(shard.view(np.int64)), batch.column(0).take(at), batch.column(1).take(at), pa.array(first.astype(np.int32)), pa.array(windows.astype(np.int32))], names=["shard", "doc_id", "row", "first", "n"])

    return docs.where("doc_id is not null").mapInArrow(lean(run), "shard long, doc_id long, row long, first int, n int")


def _texts(found: DataFrame) -> DataFrame:
    """Segments with their words; in crowded shards with their windows' hashes too."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for batch in common.pieces(batches, 2):
            cols: list[list] = [[] for _ in range(6)]
            for doc, row, text, wanted in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), common.utf8(batch.column(2)), batch.column(3).to_pylist(), strict=True):
                ws = text.split()
                marks = Hasher.rolling(hasher.values(ws), WINDOW).view(np.int64) if any(s["crowded"] for s in wanted) else None
                for s in wanted:
                    a, n = s["first"], s["n"]
                    for c, x in zip(cols, (s["shard"], doc, row, a, b" ".join(ws[a : a + n + WINDOW - 1]).decode(), marks[a : a + n] if s["crowded"] else None), strict=True):
                        c.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["shard", "doc_id", "row", "first", "words", "marks"])

    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.list_(pa.int64())]
    return found.mapInArrow(lean(run), "shard long, doc_id long, row long, first int, words string, marks array<long>")


def _seen(parts: DataFrame) -> DataFrame:
    """Of segments (shard, doc_id, row, first, words): (row, first, words, seen), seen[i] the least id with window i,
    where that is another's and less. Rows that have none are left out unless `row` is null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, automaton = None, Automaton()
        for batch in batches:
            out: list[tuple] = []
            for s, doc, row, first, words in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                if s != shard:
                    shard, automaton = s, Automaton()
                ws = words.split(" ")
                got = automaton.match(ws, WINDOW)
                if None in got:
                    automaton.add(ws, doc)
                seen = [doc if g is None else g for g in got]
                if row is None or any(g < doc for g in seen):
                    out.append((s, row, first, words if row is None else None, seen, doc))
            cols = list(zip(*out, strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["shard", "row", "first", "words", "seen", "doc_id"])

    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.list_(pa.int64()), pa.int64()]
    ordered = parts.select("shard", "doc_id", "row", "first", "words").repartition("shard").sortWithinPartitions("shard", "doc_id", "row", "first")
    return ordered.mapInArrow(lean(run), "shard long, row long, first int, words string, seen array<long>, doc_id long")


def _trimmed(crowded: DataFrame) -> DataFrame:
    """Segments of crowded shards, cut down to runs of windows that two documents have."""
    w = crowded.select("shard", "doc_id", "row", "first", F.posexplode("marks").alias("pos", "mark"))
    twice = cut(w.groupBy("shard", "mark").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi").select("shard", "mark"))
    kept = joins.split(w, twice, ["shard", "mark"], how="left_semi").groupBy("doc_id", "row", "first").agg(F.sort_array(F.collect_set("pos")).alias("pos"))
    starts = F.filter("pos", lambda p, i: (i == 0) | (F.get(F.col("pos"), i - 1) != p - 1))
    ends = F.filter("pos", lambda p, i: F.coalesce(F.get(F.col("pos"), i + 1) != p + 1, F.lit(True)))
    each = crowded.join(kept, ["doc_id", "row", "first"]).select("shard", "doc_id", "row", "first", F.split("words", " ").alias("ws"), F.explode(F.arrays_zip(starts.alias("a"), ends.alias("b"))).alias("run"))
    return each.select("shard", "doc_id", "row", (F.col("first") + F.col("run.a")).cast("int").alias("first"), F.array_join(F.slice("ws", F.col("run.a") + 1, F.col("run.b") - F.col("run.a") + WINDOW), " ").alias("words"))


def removals(docs: DataFrame) -> DataFrame:
    """(doc_id, row, at) of a table (doc_id, row, text): which windows, by their first words, cover words that go."""
    anchors = stage(_anchors(docs), "anchors")
    shards = anchors.groupBy("shard").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.count("*").alias("many")).where("lo < hi").select("shard", (F.col("many") > CROWD).alias("crowded"))
    shards = cut(shards)
    wanted = joins.split(anchors, shards, ["shard"]).groupBy("doc_id", "row").agg(F.collect_set(F.struct("shard", "first", "n", "crowded")).alias("wanted"))
    parts = stage(_texts(docs.join(wanted, ["doc_id", "row"]).select("doc_id", "row", "text", "wanted")), "segments")
    plain = _seen(parts.where("marks is null"))
    trimmed = stage(_trimmed(parts.where("marks is not null")), "trimmed")
    one = trimmed.groupBy("shard", "words").agg(F.min("doc_id").alias("doc_id")).select("shard", "doc_id", F.lit(None).cast("long").alias("row"), F.lit(0).alias("first"), "words")
    told = cut(_seen(one).select("shard", "words", "seen"))
    crowd = joins.split(trimmed, told, ["shard", "words"]).select("row", "first", "seen", "doc_id")
    both = plain.select("row", "first", "seen", "doc_id").unionByName(crowd)
    hit = F.filter(F.transform("seen", lambda s, i: F.when(s < F.col("doc_id"), F.col("first") + i)), lambda x: x.isNotNull())
    # equal rows of one id give equal lists, of which one stays
    return both.select("doc_id", "row", hit.alias("at")).where(F.size("at") > 0).groupBy("doc_id", "row").agg(F.flatten(F.collect_set("at")).alias("at"))


def _gone(n: int, at: list[int] | None) -> np.ndarray | None:
    """Which of n words go."""
    if not at:
        return None
    steps = np.zeros(n + 1, np.int64)
    at = np.unique(at)
    np.add.at(steps, at, 1)
    np.add.at(steps, at + WINDOW, -1)
    return np.cumsum(steps[:-1]) > 0


def _joined(docs: DataFrame) -> DataFrame:
    keyed = docs.select(F.struct("*").alias("_row"), F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("doc_id", "text").alias("row"))
    gone = removals(keyed.select("doc_id", "row", F.col("_row")["text"].alias("text"))).select(F.col("doc_id").alias("_d"), F.col("row").alias("_r"), "at")
    return keyed.join(gone, (F.col("row") == F.col("_r")) & (F.col("doc_id") == F.col("_d")), "left").select("_row", "doc_id", "at")


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.pieces(batches, 1):
            n, removed, sha = [], [], []
            for text, at in zip(common.utf8(batch.column(1)), batch.column(2).to_pylist(), strict=True):
                ws = text.split()
                gone = _gone(len(ws), at)
                n.append(len(ws))
                removed.append(0 if gone is None else int(gone.sum()))
                kept = ws if gone is None else [ws[i] for i in np.flatnonzero(~gone)]
                sha.append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(sha)], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return _joined(docs.select("doc_id", "text")).select("doc_id", F.col("_row")["text"].alias("text"), "at").mapInArrow(lean(run), "doc_id long, n_words long, n_removed long, kept_sha256 string")


def clean(docs: DataFrame, n_chars: str | None = "n_chars") -> DataFrame:
    """The documents with their own columns, the repeated words cut out of `text`, whole texts that repeat left out.

    What separates the words that stay is as it was; `n_chars`, if there is such a column, counts the new text.
    """

    @F.pandas_udf("string")
    def cut(texts, ats):
        out = []
        for text, at in zip(texts, ats, strict=True):
            if at is None or text is None:
                out.append(text)
                continue
            data = text.encode()
            places = [m.span() for m in _WORD.finditer(data)]
            gone = _gone(len(places), list(at))
            if gone.all():
                out.append(None)
                continue
            kept, begin = [], 0
            for i in np.flatnonzero(np.diff(np.concatenate([[0], gone.astype(np.int8), [0]])) > 0):
                kept.append(data[begin : places[i][0]])
                j = i
                while j < len(places) and gone[j]:
                    j += 1
                begin = places[j][0] if j < len(places) else places[-1][1]
            kept.append(data[begin:])
            out.append(b"".join(kept).decode())
        return type(texts)(out, dtype=object)

    text = F.col("_row")["text"]
    some = F.col("at").isNotNull()  # the others send nothing to Python
    touched = _joined(docs).withColumn("new", F.when(some, cut(F.when(some, text), "at")).otherwise(text)).where("at is null or new is not null")
    columns = [F.when(F.col("at").isNull(), F.col("_row")["n_chars"]).otherwise(F.length("new")).cast(docs.schema[c].dataType).alias(c) if c == n_chars else F.col("new").alias(c) if c == "text" else F.col("_row")[c].alias(c) for c in docs.columns]
    return touched.select(*columns)
