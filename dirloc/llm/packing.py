"""Packing documents into sequences of bounded length, in order, by dynamic programming.

The ids of a task's documents stand end to end. Windows may be cut at the ends of documents and of sentences, and, at
a higher price, inside sentences longer than a quarter of a window and near the end of the task's stream. The plan
that is chosen has the least padding plus penalties for cuts inside documents. A sequence whose length is a power of
two needs no padding. The best start of a padded window is the least value in a sliding range, which a monotone queue
gives in constant time; the starts that make a power of two are looked up.

The stream is planned in runs of about RUN ids; a run's plan ends at the cheapest cut within its last window and the
rest goes on to the next run, so memory is bounded by a run and a document. Tasks pack their own input in its order,
so nothing is shuffled and a task that runs again makes the same sequences.

Defined results: a null or empty text is the end id alone; a very long text is planned in runs; plans that cost the same
take the earlier cut; repeated rows are packed each by itself and told apart by `row`; an empty table gives no pieces;
null ids are kept; only id and text are read, so further columns, whatever their names, do not matter; ids are whole
numbers (others fail in the cast).
"""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.llm import common, tokens
from dirloc.plans.lineage import lean

CAPACITY, END, RUN = 2048, 1, 400_000
#: Prices in padding tokens: of a sequence, of a cut at the end of a sentence, of a cut inside one.
SEQUENCE, SENTENCE, INSIDE = 256.0, 1.0, 16.0


def plan(places: list[int], prices: list[float], capacity: int = CAPACITY) -> tuple[list[float], list[int]]:
    """For each cut the least cost of the stream up to it, and the cut before; places rise from 0, no step over `capacity`."""
    index = {p: i for i, p in enumerate(places)}
    powers = [1 << k for k in range(capacity.bit_length()) if 1 << k <= capacity]
    cost, back = [0.0], [-1]
    queue: deque[tuple[float, int]] = deque([(0.0, 0)])  # (cost + place, cut), both rising
    for j in range(1, len(places)):
        at = places[j]
        while places[queue[0][1]] < at - capacity:
            queue.popleft()
        best, i = queue[0]
        best += capacity - at
        for p in powers:
            k = index.get(at - p)
            if k is not None and cost[k] < best:
                best, i = cost[k], k
        best += prices[j] + SEQUENCE
        cost.append(best)
        back.append(i)
        key = best + at
        while queue and queue[-1][0] >= key:
            queue.pop()
        queue.append((key, j))
    return cost, back


def candidates(ids: np.ndarray, ends: np.ndarray, sentence: np.ndarray, capacity: int, last: bool) -> tuple[list[int], list[float]]:
    """Places where the stream may be cut, and their prices. `ends`: where its documents end."""
    n = len(ids)
    price = np.full(n + 1, np.inf)
    price[np.flatnonzero(sentence[ids]) + 1] = SENTENCE
    price[ends] = 0
    at = np.flatnonzero(np.isfinite(price))
    at = np.concatenate([[0], at[at > 0]])
    wide = np.flatnonzero(np.diff(at) > capacity // 4)
    for k in wide.tolist():
        price[at[k] + capacity // 4 : at[k + 1] : capacity // 4] = INSIDE
    if last:
        tail = price[max(1, n - capacity) : n]
        tail[~np.isfinite(tail)] = INSIDE
    price[0] = 0
    at = np.flatnonzero(np.isfinite(price))
    return at.tolist(), price[at].tolist()


def _pack(stream: Iterator[tuple[tuple[int, int], np.ndarray]], sentence: np.ndarray, first_sequence: int, capacity: int) -> Iterator[tuple]:
    """((doc_id, row), ids) in order to pieces ((doc_id, row), start, ids, doc_tokens, sequence_id, offset)."""
    sequence = first_sequence
    held: list[tuple[tuple[int, int], int, int, np.ndarray]] = []  # document, its ids in all, the first that is held, ids
    size = 0

    def flush(last: bool) -> Iterator[tuple]:
        nonlocal sequence, held, size
        ids = np.concatenate([h[3] for h in held])
        ends = np.cumsum([len(h[3]) for h in held])
        places, prices = candidates(ids, ends, sentence, capacity, last)
        cost, back = plan(places, prices, capacity)
        j = len(places) - 1
        if not last:
            j = min((i for i in range(len(places) - 1, 0, -1) if places[i] > places[-1] - capacity), key=cost.__getitem__)
        windows = [places[j]]
        while j:
            j = back[j]
            windows.append(places[j])
        windows.reverse()
        k, begin = 0, 0  # document, its place in the stream
        for a, b in zip(windows, windows[1:], strict=False):
            at = a
            while at < b:
                doc, total, first, own = held[k]
                to = min(b, begin + len(own))
                yield doc, first + at - begin, own[at - begin : to - begin], total, sequence, at - a
                at = to
                if at == begin + len(own):
                    begin += len(own)
                    k += 1
            sequence += 1
        rest = windows[-1] - begin
        held = [(d, t, f + rest * (i == 0), own[rest:] if i == 0 else own) for i, (d, t, f, own) in enumerate(held[k:])]
        size = sum(len(h[3]) for h in held)

    for doc, ids in stream:
        held.append((doc, len(ids), 0, ids))
        size += len(ids)
        if size >= RUN:
            yield from flush(False)
    if size:
        yield from flush(True)


def pack(docs: DataFrame, *, file: str | None = None, capacity: int = CAPACITY, end: int = END, with_ids: bool = False, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, row and, if wanted, ids.

    `row` numbers the rows of the input, so that the pieces of each copy of a document are known.
    """
    file = file or tokens.path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = tokens.encoder(file)
        sentence = np.zeros(enc.tokenizer.get_vocab_size(), bool)
        for token, i in enc.tokenizer.get_vocab().items():
            sentence[i] = token.removesuffix("</w>").endswith((".", "!", "?"))

        def stream() -> Iterator[tuple[tuple[int, int], np.ndarray]]:
            row = TaskContext.get().partitionId() << 33
            for batch in common.pieces(batches, 1):
                for d, ids in zip(batch.column(0).to_pylist(), enc.each(batch.column(1), end), strict=True):
                    yield (d, row), ids
                    row += 1

        rows: list[tuple] = []

        def out() -> pa.RecordBatch:
            cols = list(zip(*rows, strict=True))
            rows.clear()
            arrays = [pa.array(c, pa.int64()) for c in cols[:8]]
            return pa.RecordBatch.from_arrays(arrays + [pa.array(c, pa.list_(pa.int32())) for c in cols[8:]], names=[*names, *["ids"] * with_ids])

        for (d, row), start, ids, total, sequence, offset in _pack(stream(), sentence, TaskContext.get().partitionId() << 40, capacity):
            rows.append((d, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, sequence, offset, row, *([ids] if with_ids else [])))
            if len(rows) >= 5000:
                yield out()
        if rows:
            yield out()

    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "row"]
    schema = ", ".join(f"{n} long" for n in names) + ", ids array<int>" * with_ids
    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(lean(run), schema)
