"""Exact nearest vectors by inner product, as a join over Voronoi cells.

Components become floor(256 x). Pivots drawn from a bounded sample part the vectors into cells; each cell's summary
holds its size, its greatest distance from the pivot and its greatest norm. Queries are grouped by their pivots too. For
a group of queries and a cell of data the summaries bound every inner product from above and below: by
Cauchy-Schwarz, q.x is within |q| r of q.p, r the cell's radius, and q.p within u |p| of the group pivot's g.p, u the
group's radius. Cells whose lower bounds already promise enough better vectors rule out cells whose upper bound is
lower; the others are sent to the group, in blocks of bounded size, and each pair of blocks is solved by a matrix
product that gives the best k per query. A query's best k of all its blocks are its result. Pairs of blocks are dealt by
both blocks, so a large cell is work for many tasks.

Defined results: vectors that are null or hold a null, NaN or infinite component take no part; very long vectors are in
blocks of fewer rows; shorter vectors count as filled up with zeros; ties go to the smaller id; rows that repeat an id
are candidates each by itself, but never of a query with that id, and as queries each has its own k results; with fewer
than k candidates all are returned; an empty table gives an empty result; only id and vector are read, so further
columns, whatever their names, do not matter; ids are whole numbers (others fail in the cast), null ids take no part.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dirloc.plans.lineage import stage

FACTOR, BEST = 256, 5
#: A quarter of the square root of the vectors' number is the number of pivots, drawn by the hashes of ids, at most so many.
MOST_PIVOTS = 512
#: Most rows and bytes of a block, bytes that a task holds; vectors of so many bytes in all are broadcast.
BLOCK, BLOCK_BYTES, HELD_BYTES, BROADCAST_BYTES = 4096, 4 << 20, 64 << 20, 32 << 20
#: Sums under this are exact as doubles.
EXACT = 2.0**52


def _rows(width: int) -> int:
    return max(16, min(BLOCK, BLOCK_BYTES // (8 * width)))


def whole(df: DataFrame, vec_id: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(id, x): vectors with every component turned into floor(256 x); others are dropped."""
    x = F.transform(F.col(vector), lambda v: F.floor(v.cast("double") * FACTOR))
    finite = F.forall(F.col(vector), lambda v: v.isNotNull() & ~F.isnan(v.cast("double")) & (F.abs(v.cast("double")) < float("inf")))
    return df.where(F.col(vec_id).isNotNull() & F.col(vector).isNotNull() & finite).select(F.col(vec_id).cast("long").alias("id"), x.alias("x"))


def _matrix(lists: pa.Array, width: int) -> np.ndarray:
    flat = pa.compute.list_flatten(lists).to_numpy(zero_copy_only=False).astype(np.float64)
    n = pa.compute.list_value_length(lists).to_numpy(zero_copy_only=False)
    if (n == width).all():
        return flat.reshape(-1, width)
    out = np.zeros((len(n), width))
    out[np.arange(width) < n[:, None]] = flat
    return out


NAMES = ["query", "cell", "n", "radius", "norm", "ids", "numbers", "data"]
KINDS = [pa.int32(), pa.int32(), pa.int64(), pa.float64(), pa.float64(), pa.binary(), pa.binary(), pa.binary()]
SCHEMA = "query int, cell int, n long, radius double, norm double, ids binary, numbers binary, data binary"


def _cells(rows: DataFrame, pivots: np.ndarray, modulus: int) -> DataFrame:
    """Blocks of the rows of a task and cell, of queries also by themselves: query, cell, n, radius, norm, ids, the
    numbers of the rows, and the vectors."""
    width = pivots.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, int], list[tuple[np.ndarray, ...]]] = {}
        sizes: dict[tuple[int, int], int] = {}
        number = TaskContext.get().partitionId() << 33

        def out(key: tuple[int, int]) -> pa.RecordBatch:
            ids, numbers, x, d = (np.concatenate(c) for c in zip(*held.pop(key), strict=True))
            sizes.pop(key)
            row = [*key, len(ids), float(d.max()), float(np.linalg.norm(x, axis=1).max()), ids.astype("<i8").tobytes(), numbers.astype("<i8").tobytes(), x.astype("<f8").tobytes()]
            return pa.RecordBatch.from_arrays([pa.array([c], k) for c, k in zip(row, KINDS, strict=True)], names=NAMES)

        for batch in batches:
            for start in range(0, batch.num_rows, _rows(width)):
                part = batch.slice(start, _rows(width))
                ids, x = part.column(0).to_numpy(), _matrix(part.column(1), width)
                numbers = np.arange(number, number + len(ids))
                number += len(ids)
                cell = ((pivots * pivots).sum(1) - 2 * x @ pivots.T).argmin(1)
                dist = np.linalg.norm(x - pivots[cell], axis=1)
                for q in (0, 1):
                    mine = np.ones(len(ids), bool) if not q else ids % modulus == 0
                    for c in np.unique(cell[mine]).tolist():
                        at = np.flatnonzero(mine & (cell == c))
                        held.setdefault((q, c), []).append((ids[at], numbers[at], x[at], dist[at]))
                        sizes[q, c] = sizes.get((q, c), 0) + len(at)
                        if sizes[q, c] >= _rows(width):
                            yield out((q, c))
                while sum(sizes.values()) * width * 8 > HELD_BYTES:
                    yield out(max(sizes, key=sizes.__getitem__))
        for key in list(held):
            yield out(key)

    return rows.mapInArrow(run, SCHEMA)


def _merged(blocks: DataFrame, told: list[tuple], width: int) -> DataFrame:
    """Blocks of a cell from all tasks put together to whole ones, each with a number, `block`.

    A large cell's blocks are dealt over tasks; `told` has the rows of each cell.
    """
    most = 64 * _rows(width)
    spread = blocks.sparkSession.createDataFrame([(r[0], r[1], -(-r[2] // most)) for r in told], "query int, cell int, salts long")
    salted = blocks.join(F.broadcast(spread), ["query", "cell"]).withColumn("salt", F.pmod(F.xxhash64("numbers"), F.col("salts")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = TaskContext.get().partitionId() << 33
        key, held = None, []

        def out() -> pa.RecordBatch:
            nonlocal block
            row = [*key, sum(h[0] for h in held), max(h[1] for h in held), max(h[2] for h in held), *(b"".join(h[k] for h in held) for k in (3, 4, 5)), block]
            held.clear()
            block += 1
            return pa.RecordBatch.from_arrays([pa.array([c], k) for c, k in zip(row, [*KINDS, pa.int64()], strict=True)], names=[*NAMES, "block"])

        for batch in batches:
            for i in range(batch.num_rows):
                query, cell, *rest = (batch.column(k)[i].as_py() for k in range(8))
                if held and ((query, cell) != key or sum(h[0] for h in held) + rest[0] > _rows(width)):
                    yield out()
                key = query, cell
                held.append(rest)
        if held:
            yield out()

    return salted.repartition("query", "cell", "salt").sortWithinPartitions("query", "cell").select(*NAMES).mapInArrow(run, SCHEMA + ", block long")


def needed(queries: dict[int, tuple[float, float]], cells: dict[int, tuple[int, float, float]], pivots: np.ndarray, best: int, own: int = 1) -> list[tuple[int, int]]:
    """Pairs of a query group and a data cell that can matter. queries: radius, norm; cells: size, radius, norm; at most
    `own` rows have a query's id."""
    out = []
    norms = np.linalg.norm(pivots, axis=1)
    names = np.array(list(cells))
    sizes, radius, norm = (np.array([cells[c][k] for c in cells], float) for k in range(3))
    for g, (u, qn) in queries.items():
        mid = pivots[names] @ pivots[g]
        slack = u * norms[names] + qn * radius
        low, high = np.maximum(mid - slack, -qn * norm), np.minimum(mid + slack, qn * norm)
        order = np.argsort(-low, kind="stable")
        enough = np.flatnonzero(np.cumsum(sizes[order]) >= best + own)
        floor = low[order[enough[0]]] if len(enough) else -np.inf
        margin = 1e-9 * max(1.0, abs(floor)) if np.isfinite(floor) else 0.0
        out += [(g, int(c)) for c in names[high >= floor - margin]]
    return out


def _top(s: np.ndarray, best: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows and columns of the `best` greatest of each row; of equals the first columns."""
    k = min(best, s.shape[1])
    at = np.argpartition(-s, k - 1, axis=1)[:, :k]
    kth = np.take_along_axis(s, at, 1).min(1)
    for r in np.flatnonzero((s >= kth[:, None]).sum(1) > k):
        equal = np.flatnonzero(s[r] >= kth[r])
        at[r] = equal[np.argsort(-s[r, equal], kind="stable")[:k]]
    return np.repeat(np.arange(len(s)), k), at.ravel()


def _solve(pairs: DataFrame, width: int, best: int) -> DataFrame:
    """The best of each query in each pair of blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                qi, qn, qd, xi, xd = (batch.column(k)[row].as_py() for k in range(5))
                qi, qn, xi = np.frombuffer(qi, "<i8"), np.frombuffer(qn, "<i8"), np.frombuffer(xi, "<i8")
                q, x = np.frombuffer(qd, "<f8").reshape(len(qi), width), np.frombuffer(xd, "<f8").reshape(len(xi), width)
                order = np.argsort(xi, kind="stable")
                xi, x = xi[order], x[order]
                exact = width * float(np.abs(q).max(initial=0)) * float(np.abs(x).max(initial=0)) < EXACT
                least = -np.inf if exact else np.iinfo(np.int64).min + 1
                for start in range(0, len(qi), 512):
                    ids = qi[start : start + 512]
                    s = q[start : start + 512] @ x.T if exact else (q[start : start + 512].astype(np.int64) @ x.astype(np.int64).T)
                    s[ids[:, None] == xi] = least
                    r, c = _top(s, best)
                    there = s[r, c] > least
                    r, c = r[there], c[there]
                    yield pa.RecordBatch.from_arrays([pa.array(v) for v in (ids[r], qn[start : start + 512][r], xi[c], s[r, c].astype(np.int64))], names=["query_id", "number", "vec_id", "score"])

    return pairs.mapInArrow(run, "query_id long, number long, vec_id long, score long")


def search(vectors: DataFrame, *, modulus: int = 50, best: int = BEST, vec_id: str = "vec_id", vector: str = "embedding", pivots: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: of each row whose id is divisible by `modulus`, the `best` others."""
    spark = vectors.sparkSession
    rows = whole(vectors, vec_id, vector)
    n, width = rows.agg(F.count("*"), F.max(F.size("x"))).first()
    nothing = spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    if not n:
        return nothing
    wanted = pivots or min(MOST_PIVOTS, max(8, math.isqrt(n) // 4))
    drawn = rows.orderBy(F.xxhash64("id"), "id").limit(wanted).collect()
    p = np.zeros((len(drawn), max(1, width)))
    for i, r in enumerate(drawn):
        p[i, : len(r["x"])] = r["x"]
    p = np.unique(p, axis=0)
    blocks = stage(_cells(rows, p, modulus), "voronoi")
    told = [tuple(r) for r in blocks.groupBy("query", "cell").agg(F.sum("n"), F.max("radius"), F.max("norm")).collect()]  # two rows for each pivot at most
    queries = {r[1]: (r[3], r[4]) for r in told if r[0]}
    cells = {r[1]: (r[2], r[3], r[4]) for r in told if not r[0]}
    own = rows.where(F.col("id") % modulus == 0).groupBy("id").count().agg(F.max("count")).first()[0]
    pairs = needed(queries, cells, p, best, own or 1)
    if not pairs:
        return nothing
    held = stage(_merged(blocks, told, p.shape[1]), "cells")
    wanted = F.broadcast(spark.createDataFrame(pairs, "g int, c int"))  # the square of the pivots' number at most
    q, x = held.where("query = 1"), held.where("query = 0")
    met = q.select(F.col("cell").alias("g"), F.col("block").alias("qb")).join(wanted, "g").join(x.select(F.col("cell").alias("c"), F.col("block").alias("xb")), "c").select("qb", "xb")
    met = met.join(q.select(F.col("block").alias("qb"), F.col("ids").alias("qi"), F.col("numbers").alias("qn"), F.col("data").alias("qd")), "qb")
    data = x.select(F.col("block").alias("xb"), F.col("ids").alias("xi"), F.col("data").alias("xd"))
    if n * p.shape[1] * 8 <= BROADCAST_BYTES:  # few vectors: tasks by the number of pairs, not by their bytes
        met, data = met.repartition(2 * spark.sparkContext.defaultParallelism, "xb", "qb"), F.broadcast(data)
    met = met.join(data, "xb")
    found = _solve(met.select("qi", "qn", "qd", "xi", "xd"), p.shape[1], best)
    rank = F.row_number().over(Window.partitionBy("query_id", "number").orderBy(F.desc("score"), "vec_id"))
    return found.select("query_id", rank.alias("rank"), "vec_id", "score").where(F.col("rank") <= best)
