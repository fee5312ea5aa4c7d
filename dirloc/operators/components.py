"""Connected components of a graph whose edges are rows: every vertex gets the least vertex that it reaches.

Each round joins a vertex's least neighbour back and contracts the graph, so the edges left shrink fast; two rounds'
work on rows of two numbers is all that is shuffled, nothing gathers a component in one place, a vertex with very many
neighbours is aggregated in part before the shuffle and its moves are broadcast. Before the first round each task
contracts the edges that it already holds; once a bounded number of edges is left, one task contracts them. Every
round's result is cut, so plans do not grow.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.plans.lineage import cut, lean

#: A task contracts so many edges at a time.
BLOCK = 500_000
ROUNDS = 60
#: A vertex of more rows than this is joined by broadcast; there are at most so many of them.
HEAVY, MOST_HEAVY = 20_000, 100_000


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A star for each component of a block of edges: from every vertex to the least."""
    held: list[pa.RecordBatch] = []

    def out() -> pa.RecordBatch:
        t = pa.Table.from_batches(held)
        held.clear()
        names, at = np.unique(np.concatenate([t[0].to_numpy(), t[1].to_numpy()]), return_inverse=True)
        label = least_label(len(names), at[: t.num_rows], at[t.num_rows :])
        moved = label != np.arange(len(names))
        return pa.RecordBatch.from_arrays([pa.array(names[moved]), pa.array(names[label[moved]])], names=["a", "b"])

    rows = 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows > BLOCK:
            yield out()
            rows = 0
    if held:
        yield out()


def least_label(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least vertex of each vertex's component, vertices being 0 to n - 1."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        while not np.array_equal(new, hop := new[new]):
            new = hop
        if np.array_equal(new, label):
            return label
        label = new


def _follow(rows: DataFrame, column: str, moves: DataFrame, n: int) -> DataFrame:
    """`rows` (a, b), at most `n`, with `column` moved on by `moves` (a, b) where they tell of it.

    Vertices of very many rows are few; their moves are broadcast, so that no task gets all rows of one vertex.
    """
    limit = max(HEAVY, n // MOST_HEAVY)
    to = moves.select(F.col("a").alias("x"), F.col("b").alias("y"))
    moved = lambda df, y: df.select(*[F.coalesce(y, c).alias(c) if c == column else c for c in ("a", "b")])
    heavy = rows.groupBy(F.col(column).alias("v")).agg(F.count("*").alias("k")).where(F.col("k") > limit)
    heavy = cut(heavy.join(to, F.col("v") == F.col("x"), "left").select("v", F.coalesce("y", "v").alias("z"))) if n > limit else None
    if heavy is None or heavy.isEmpty():
        return moved(rows.join(to, F.col(column) == F.col("x"), "left"), "y")
    told = rows.join(F.broadcast(heavy), F.col(column) == F.col("v"), "left")
    rest = told.where("z is null").select("a", "b").join(to, F.col(column) == F.col("x"), "left")
    return moved(told.where("z is not null"), "z").unionByName(moved(rest, "y"))


def label(edges: DataFrame, a: str = "a", b: str = "b", *, local: bool = True, small: int = BLOCK) -> DataFrame:
    """(vertex, component) of each vertex that has an edge to another; `a` and `b` are longs.

    Edges with a null end are left out. An empty input gives an empty result. `local` contracts blocks of edges in
    Python first, and at most `small` edges (a few megabytes) in one task; without it only built-in functions run.
    """
    e = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a is not null and b is not null and a != b")
    down = lambda df: df.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b").distinct()
    if local:
        e = e.mapInArrow(lean(_contract), "a long, b long")
    e = cut(down(e))
    moves: list[tuple[DataFrame, int]] = []
    for _ in range(ROUNDS):
        n = e.count()
        if not n:
            break
        if local and n <= min(small, BLOCK):
            last = e.coalesce(1).mapInArrow(lean(_contract), "a long, b long")
            moves.append((cut(last) if moves else last, n))
            break
        # every vertex points at its least neighbour, if that is less than itself
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = cut(both.groupBy("a").agg(F.min("b").alias("b")).where("b < a"))
        # one hop more, so that chains halve
        move = cut(_follow(least, "b", least, n))
        moves.append((move, n))
        # the edges, between what their ends have moved to
        e = down(_follow(_follow(e, "a", move, n), "b", move, n))
        if local:
            e = down(e.mapInArrow(lean(_contract), "a long, b long"))
        e = cut(e)
    else:
        raise RuntimeError("components did not settle")
    if not moves:
        return e.select(F.col("a").alias("vertex"), F.col("b").alias("component"))
    # a vertex moves in one round after another: what moved last is nearest the root; a join for each round
    out = moves[-1][0]
    for move, n in reversed(moves[:-1]):
        out = cut(_follow(move, "b", out, n).unionByName(out).groupBy("a").agg(F.min("b").alias("b")))
    # with the roots themselves
    named = out.select(F.explode(F.array("a", "b")).alias("vertex"), F.col("b").alias("component"))
    return named.groupBy("vertex").agg(F.min("component").alias("component"))
