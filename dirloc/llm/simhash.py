"""Near-duplicates by SimHash, with pigeonring filtering of candidates.

A fingerprint's 64 bits stand in a ring of 8 segments. If two fingerprints differ in at most 3 bits, then from some
segment on, every chain of l segments differs in at most 3 l / 8 bits: none in the first two segments, at most one in
the first five, two in the first seven. So a pair agrees, for one of the 8 starts, on 16 bits and on one of the two
halves of the next 24: 16 keys of 28 bits for each fingerprint find all pairs. In a key's bucket the chain is checked
first, then all bits.

Equal fingerprints are one vertex, named by its bits. A bucket gives a spanning forest of its links and not its pairs, so a large group
of near copies costs rows in proportion to its size; a large bucket is split on its varying bits, of which some
quarter must agree. Components come from the edges in distributed rounds.

Defined results: null, empty and blank texts have fingerprint zero and link like any other; a text of fewer than three
words is one shingle; very long texts count whole; a bit in exactly half the shingles is 0; equal texts and repeated
rows share a fingerprint and each has its row; a null id never names a group that has another; an empty table gives an
empty result; further columns, whatever their names, do not matter; ids are whole numbers (others fail in the cast).
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common
from dirloc.operators import components
from dirloc.plans import joins
from dirloc.plans.lineage import cut, lean

SHINGLE, SEED, MOST_BITS, SEGMENTS = 3, 42, 3, 8
#: A bucket of more fingerprints is split further.
BUCKET = 4096
#: The rows of a key that has more are dealt over tasks by quarters of their bits.
CROWD = 20_000


def fingerprint(text: bytes) -> int:
    ws = text.lower().split()  # bytes: A-Z only, and at the six separators only
    if not ws:
        return 0
    whole = b" ".join(ws)
    if len(ws) < SHINGLE:
        hashes = [xxhash.xxh64_intdigest(whole, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, ws), np.int64, len(ws)) + 1)
        starts = np.concatenate([[0], ends[: -SHINGLE]])
        hashes = list(map(xxhash.xxh64_intdigest, map(whole.__getitem__, map(slice, starts.tolist(), (ends[SHINGLE - 1 :] - 1).tolist())), repeat(SEED)))
    bits = np.unpackbits(np.array(hashes, "<u8").view(np.uint8), bitorder="little").reshape(-1, 64).sum(0, dtype=np.int64)
    return int(np.packbits(2 * bits > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp) with the fingerprint's bits as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.pieces(batches, 1):
            fp = np.array([fingerprint(t) for t in common.utf8(batch.column(1))], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp)], names=["doc_id", "fp"])

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, fp long")


def keys(fp: Column) -> Column:
    """The 16 keys of a fingerprint; the upper bits number the key's kind."""
    out = []
    for i in range(SEGMENTS):
        ring = F.shiftleft(fp, 8 * i).bitwiseOR(F.shiftrightunsigned(fp, 64 - 8 * i)) if i else fp
        first = F.shiftrightunsigned(ring, 48)
        halves = F.shiftrightunsigned(ring, 36).bitwiseAND(F.lit(0xFFF)), F.shiftrightunsigned(ring, 24).bitwiseAND(F.lit(0xFFF))
        out += [F.shiftleft(first, 12).bitwiseOR(h).bitwiseOR(F.lit((2 * i + k) << 28)) for k, h in enumerate(halves)]
    return F.array(*out)


def near(x: np.ndarray, y: np.uint64, start: int) -> np.ndarray:
    """Which of `x` are within MOST_BITS of `y`: the chain of five segments from `start` first, then all bits."""
    d = x ^ y
    ring = (d << np.uint64(8 * start)) | (d >> np.uint64(64 - 8 * start)) if start else d
    at = np.flatnonzero(np.bitwise_count(ring >> np.uint64(24)) <= MOST_BITS * 5 // SEGMENTS)
    return at[np.bitwise_count(d[at]) <= MOST_BITS]


def _forest(fp: np.ndarray, at: np.ndarray, start: int | None) -> list[tuple[np.ndarray, np.ndarray]]:
    """Links that connect what is connected in a bucket of fingerprints `fp[at]`, as arrays of both ends."""
    if len(at) > BUCKET:
        x = fp[at]
        varying = int(np.bitwise_or.reduce(x ^ x[0]))
        bits = [i for i in range(64) if varying >> i & 1]
        if len(bits) > MOST_BITS:
            found = []
            for part in (bits[k :: MOST_BITS + 1] for k in range(MOST_BITS + 1)):
                v = x & np.uint64(sum(1 << i for i in part))
                order = np.argsort(v, kind="stable")
                for group in np.split(order, np.flatnonzero(np.diff(v[order])) + 1):
                    if len(group) > 1:
                        found += _forest(fp, at[group], None)
            return found
    found = []
    left = at
    queue: list[int] = []
    while len(left) or queue:
        if not queue:
            queue, left = [int(left[0])], left[1:]
        now = queue.pop()
        if not len(left):
            break
        hit = near(fp[left], fp[now], start) if start is not None else np.flatnonzero(np.bitwise_count(fp[left] ^ fp[now]) <= MOST_BITS)
        if len(hit):
            found.append((np.full(len(hit), now), left[hit]))
            queue += left[hit].tolist()
            left = np.delete(left, hit)
    return found


def _links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (key, part, fp, vertex), sorted by key and part; links (a, b) of vertices."""
    rest: list[list[np.ndarray]] = []

    def of(held: list[list[np.ndarray]]) -> pa.RecordBatch:
        key, part, fp, vertex = (np.concatenate(c) for c in zip(*held, strict=True))
        fp = fp.view(np.uint64)
        edge = np.flatnonzero((key[1:] != key[:-1]) | (part[1:] != part[:-1])) + 1
        starts, ends = np.concatenate([[0], edge]), np.concatenate([edge, [len(key)]])
        n = ends - starts
        two = starts[n == 2]
        two = two[np.bitwise_count(fp[two] ^ fp[two + 1]) <= MOST_BITS]
        found = [(two, two + 1)]
        for s, e in zip(starts[n > 2].tolist(), ends[n > 2].tolist(), strict=True):
            found += _forest(fp, np.arange(s, e), int(key[s] >> 29))
        a, b = (np.concatenate([x[k] for x in found]).astype(np.int64) for k in (0, 1))
        return pa.RecordBatch.from_arrays([pa.array(vertex[a]), pa.array(vertex[b])], names=["a", "b"])

    for batch in batches:
        if not batch.num_rows:
            continue
        now = [batch.column(k).to_numpy(zero_copy_only=False) for k in range(4)]
        last = int(np.searchsorted(now[0], now[0][-1]))  # the last key may go on
        if last or (rest and rest[0][0][0] != now[0][0]):
            yield of([*rest, [x[:last] for x in now]])
            rest = []
        rest.append([x[last:] for x in now])
    if rest:
        yield of(rest)


def _dealt(distinct: DataFrame) -> DataFrame:
    """(key, part, fp, vertex): rows by key; those of a crowded key by a quarter of the bits, too.

    Two fingerprints that differ in three bits agree in one quarter, so every pair that a key has is met in a part.
    """
    k = distinct.select(F.explode(keys(F.col("fp"))).alias("key"), "fp", "vertex")
    crowded = cut(k.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > CROWD).select("key", F.lit(True).alias("many")))
    quarters = F.array(*[F.xxhash64(F.lit(i), F.col("fp").bitwiseAND(F.lit(sum(1 << b for b in range(i, 64, 4)) - ((1 << 64) if i == 3 else 0)))) for i in range(4)])
    flagged = k.join(F.broadcast(crowded), "key", "left")  # at most 16 rows / CROWD keys
    return flagged.select("key", F.explode(F.when(F.col("many"), quarters).otherwise(F.array(F.lit(0).cast("long")))).alias("part"), "fp", "vertex")


def links(distinct: DataFrame) -> DataFrame:
    """(a, b): links that connect the vertices of a table (fp, vertex) of different fingerprints."""
    k = _dealt(distinct).repartition("key", "part").sortWithinPartitions("key", "part")
    return k.select("key", "part", "fp", "vertex").mapInArrow(lean(_links), "a long, b long")


def groups(prints: DataFrame) -> DataFrame:
    """(doc_id, fingerprint, component_id) of a table (doc_id, fp), with its other columns."""
    distinct = cut(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    joined = cut(components.label(links(distinct.select("fp", F.col("fp").alias("vertex")))))
    named = distinct.join(joined, F.col("fp") == F.col("vertex"), "left").select("fp", "least", F.coalesce("component", "fp").alias("group"))
    first = named.groupBy("group").agg(F.min("least").alias("component_id"))
    named = cut(joins.split(named, cut(first), ["group"]).select("fp", "component_id", "group"))
    more = [c for c in prints.columns if c not in ("doc_id", "fp")]
    return joins.split(prints, named, ["fp"]).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "group", *more)


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, component_id of each document."""
    return groups(cut(fingerprints(docs))).select("doc_id", "fingerprint", "component_id")


def keep_first(docs: DataFrame) -> DataFrame:
    """One document of each group, with its own columns: the one with the least id, of equal ids the one whose text has
    the least hash, of equal rows any one. Null ids come last. The choice is made on narrow rows; texts are shuffled once."""
    key = "_key_" + uuid.uuid4().hex  # of an id and a text; equal rows share it
    keyed = docs.withColumn(key, F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.xxhash64("text").cast("string")))
    ids = {name: keyed.schema[name].dataType.simpleString() for name in ("doc_id", key)}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.pieces(batches, 2):
            fp = np.array([fingerprint(t) for t in common.utf8(batch.column(2))], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(fp)], names=["doc_id", "key", "fp"])

    prints = keyed.select("doc_id", key, "text").mapInArrow(lean(run), f"doc_id {ids['doc_id']}, key string, fp long")
    told = groups(cut(prints.withColumn("doc_id", F.col("doc_id").cast("long"))))
    hash_ = F.substring_index("key", ":", -1).cast("long")
    first = told.groupBy("group").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", hash_.alias("h"), "key")).alias("f")).select(F.col("f.key").alias(key))
    # equal rows meet in the same partition by the join's own shuffle
    return keyed.join(first, key, "left_semi").dropDuplicates([key]).select(*docs.columns)
