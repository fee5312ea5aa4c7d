"""Regions that lie apart: no cluster and no match of one bears on another, so each can be worked on by itself.

Sightings of a type whose cells are the same or beside each other are in one region; a cell is wider than any reach. A
truth goes to the region in whose bounds, widened by the distance of a match, it lies: predictions are means of
sightings and stay within the bounds. Regions that share a truth are one.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.operators import components, local
from dirloc.plans.lineage import cut, lean

#: A cell is so many times as wide as the longest reach.
WIDE = 2
#: Regions of up to so many rows are worked on in memory, so many rows or squares of rows (which bound the pairs) at a
#: time; larger ones go through the DataFrame operators.
REGION, ROWS, SQUARES = 4_000, 50_000, 20_000_000


@dataclass(frozen=True)
class Found:
    """`rows`: sightings with `region`; `truths`: truths that one may match, with `region`; `sizes`: (region, n, blank)."""

    rows: DataFrame
    truths: DataFrame
    sizes: DataFrame


def _at(side: float) -> Callable[[str], Column]:
    return lambda c: F.floor(F.col(c) / F.lit(side)).cast("long")


def _cell(*at: Column | str) -> Column:
    """A cell's name; a clash only joins regions."""
    return F.xxhash64("sign_type", *at)


def cells(rows: DataFrame, side: float, sums: list[Column]) -> DataFrame:
    """(v, sign_type, n, sums, region) of each cell, `side` millimetres wide, that holds a row; those beside each other
    are of one region."""
    at = _at(side)
    held = rows.groupBy("sign_type", at("x_mm").alias("cx"), at("y_mm").alias("cy")).agg(F.count("*").alias("n"), *sums)
    held = cut(held.withColumn("v", _cell("cx", "cy")))
    beside = [_cell(F.col("cx") + x, F.col("cy") + y) for x, y in ((1, -1), (1, 0), (1, 1), (0, 1))]
    edges = held.select(F.col("v").alias("a"), F.explode(F.array(*beside)).alias("b"))
    named = components.label(edges.join(held.select(F.col("v").alias("b")), "b", "left_semi"))
    return cut(held.join(named, F.col("v") == F.col("vertex"), "left").withColumn("region", F.coalesce("component", "v")).drop("vertex", "component", "cx", "cy"))


def apart(rows: DataFrame, gap: float, *, most_rows: int = REGION) -> tuple[DataFrame, DataFrame]:
    """`rows` (id, sign_type, x_mm, y_mm) in two: (id, sign_type, component) of regions of up to `most_rows` rows, a
    component being what lies within `gap` metres of each other, step by step, named by its least id; and the other rows.
    """
    side = gap * 1000
    placed = F.coalesce(F.col("x_mm").isNotNull() & F.col("y_mm").isNotNull(), F.lit(False))
    held = cells(rows.where(placed), side, [])
    sizes = held.groupBy("region").agg(F.sum("n").alias("size"))
    known = cut(held.select(F.col("v").alias("_v"), "region").distinct().join(sizes, "region"))
    met = rows.where(placed).withColumn("_v", _cell(_at(side)("x_mm"), _at(side)("y_mm"))).join(known, "_v").drop("_v")
    n = known.agg(F.count("*"), F.coalesce(F.sum(F.when(F.col("size") <= most_rows, F.col("size"))), F.lit(0))).first()
    tasks = max(2 * rows.sparkSession.sparkContext.defaultParallelism, -(-n[0] // ROWS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in chunks(batches):
            ids, xy, kind = (np.concatenate([r[k] for r in chunk]) for k in (0, 1, 4))
            of = np.repeat(np.arange(len(chunk)), [len(r[0]) for r in chunk])
            a, b, _ = local.near_pairs(of, xy, side, local.Regions.ROWS)
            label = components.least_label(len(ids), a, b)
            least = np.full(len(ids), np.iinfo(np.int64).max)
            np.minimum.at(least, label, ids)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(kind), pa.array(least[label])], names=["id", "sign_type", "component"])

    place = [F.col(c).cast("double").alias(c) for c in ("x_mm", "y_mm")]
    small = met.where((F.col("size") <= most_rows) & F.col("sign_type").isNotNull()).select("region", F.col("sign_type").cast("long").alias("sign_type"), F.lit(False).alias("is_truth"), "id", *place, F.lit(0.0).alias("dir"), F.col("sign_type").cast("long").alias("unit"))
    told = small.repartition(tasks, "region").sortWithinPartitions("region").mapInArrow(run, "id long, sign_type long, component long")
    rest = met.where((F.col("size") > most_rows) | F.col("sign_type").isNull()).select(*rows.columns).unionByName(rows.where(~placed))
    return told, rest


def each(det: DataFrame, side: float, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str, *, most_rows: int = REGION) -> tuple[DataFrame, DataFrame]:
    """What `run` gives of the regions of `det` by cells `side` millimetres wide, and the rows of the others.

    `run` gets, for chunks(), regions of up to `most_rows` rows whose types and directions are known, with the type as
    unit. Rows without a place are noise and left out.
    """
    at = _at(side)
    det = det.where("x_mm is not null and y_mm is not null")
    even = F.coalesce((F.col("dir") >= 0) & (F.col("dir") < 360), F.lit(False)) & F.col("sign_type").isNotNull() & ~F.isnan("x_mm") & ~F.isnan("y_mm")
    held = cells(det, side, [F.count_if(~even).alias("odd")])
    sizes = held.groupBy("region").agg(F.sum("n").alias("_n"), (F.sum("odd") == 0).alias("_even"))
    sizes = sizes.select("region", ((F.col("_n") <= most_rows) & F.col("_even")).alias("_small"))
    known = cut(held.groupBy(F.col("v").alias("_v"), "region").agg(F.sum("n").alias("_n")).join(sizes, "region"))
    n_small = known.agg(F.sum(F.when(F.col("_small"), F.col("_n")))).first()[0] or 0
    tasks = max(2 * det.sparkSession.sparkContext.defaultParallelism, -(-n_small // (2 * ROWS)))
    met = det.withColumn("_v", _cell(at("x_mm"), at("y_mm"))).join(known.drop("_n"), "_v").drop("_v")
    place = [F.col(c).cast("double").alias(c) for c in ("x_mm", "y_mm", "dir")]
    kind = F.col("sign_type").cast("long")
    small = met.where("_small").select("region", kind.alias("sign_type"), F.lit(False).alias("is_truth"), F.col("id").cast("long").alias("id"), *place, kind.alias("unit"))
    told = small.repartition(tasks, "region").sortWithinPartitions("region").mapInArrow(lean(run), schema)
    large = cut(known.where("not _small").select("_v"))
    if large.isEmpty():
        return told, det.limit(0)
    return told, met.where("not _small").select(*det.columns)


def find(det: DataFrame, truth: DataFrame, *, reach: float, max_dist: float) -> Found:
    """Regions for clusterings by up to `reach` metres and matches within `max_dist`. Rows without a place are noise and
    left out; `blank` counts rows without a direction."""
    side, wide = WIDE * max(reach, max_dist) * 1000, max_dist * 1000
    at = _at(side)
    det = det.where("x_mm is not null and y_mm is not null")
    ends = [f(F.col(c)).alias(f"{n}_{c}") for c in ("x_mm", "y_mm") for n, f in (("low", F.min), ("high", F.max))]
    held = cells(det, side, [F.count_if(F.col("dir").isNull()).alias("blank"), *ends])
    bounds = held.groupBy("region", "sign_type").agg(*[f(f"{n}_{c}").alias(f"{n}_{c}") for c in ("x_mm", "y_mm") for n, f in (("low", F.min), ("high", F.max))])
    over = lambda c: F.explode(F.sequence(F.floor((F.col(f"low_{c}") - wide) / side).cast("long"), F.floor((F.col(f"high_{c}") + wide) / side).cast("long")))
    spread = bounds.withColumn("cx", over("x_mm")).withColumn("cy", over("y_mm")).withColumn("t", _cell("cx", "cy")).drop("cx", "cy").withColumnRenamed("sign_type", "_type")
    inside = [F.col(c).between(F.col(f"low_{c}") - wide, F.col(f"high_{c}") + wide) for c in ("x_mm", "y_mm")]
    t = truth.select("sign_id", "sign_type", "x_mm", "y_mm", "dir").withColumn("t", _cell(at("x_mm"), at("y_mm")))
    met = cut(t.join(spread, "t").where((F.col("sign_type") == F.col("_type")) & inside[0] & inside[1]).select("sign_id", "sign_type", "x_mm", "y_mm", "dir", "region"))
    shared = met.groupBy("sign_id").agg(F.min("region").alias("a"), F.collect_set("region").alias("all")).where(F.size("all") > 1)
    shared = cut(shared.select("a", F.explode("all").alias("b")))
    if not shared.isEmpty():
        names = cut(components.label(shared))
        held, met = cut(_renamed(held, names)), cut(_renamed(met, names).distinct())
    own: list[Column] = [F.col("v").alias("_v"), "region"]
    rows = det.withColumn("_v", _cell(at("x_mm"), at("y_mm"))).join(held.select(*own).distinct(), "_v").drop("_v")
    counts = held.select("region", "n", "blank").unionByName(met.select("region", F.lit(1).cast("long").alias("n"), F.col("dir").isNull().cast("long").alias("blank")))
    return Found(rows, met, counts.groupBy("region").agg(F.sum("n").alias("n"), F.sum("blank").alias("blank")))


def _renamed(rows: DataFrame, names: DataFrame) -> DataFrame:
    return rows.join(names, F.col("region") == F.col("vertex"), "left").withColumn("region", F.coalesce("component", "region")).drop("vertex", "component")


def chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[list[tuple[np.ndarray, ...]]]:
    """Lists of regions (ids, places, directions, truths, units) from rows that stand region by region."""
    held: list[pa.RecordBatch] = []
    n = 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= ROWS:
            out, rest = _split(held, last=False)
            yield from out
            held, n = rest, sum(b.num_rows for b in rest)
    yield from _split(held, last=True)[0] if held else []


def _split(held: list[pa.RecordBatch], *, last: bool) -> tuple[list[list[tuple[np.ndarray, ...]]], list[pa.RecordBatch]]:
    """Of rows that are whole regions but perhaps for the last: chunks of bounded pairs, and the rows of the last region."""
    t = pa.Table.from_batches(held).combine_chunks()
    region = t["region"].to_numpy()
    whole = len(region) if last or not len(region) else int(np.flatnonzero(region != region[-1])[-1]) + 1 if (region != region[-1]).any() else 0
    region, kind, is_truth, ids, x, y, d, unit = (c.to_numpy()[:whole] for c in t.columns)
    order = np.lexsort((unit, is_truth, kind, region))
    region, kind, is_truth, ids, unit = (c[order] for c in (region, kind, is_truth, ids, unit))
    xyd = np.column_stack([x, y, d])[order]
    starts = np.flatnonzero(np.concatenate([[True], (region[1:] != region[:-1]) | (kind[1:] != kind[:-1])])) if whole else np.zeros(0, int)
    out: list[list[tuple[np.ndarray, ...]]] = [[]]
    squares = rows = 0
    for a, b in zip(starts.tolist(), [*starts[1:].tolist(), whole]):
        m = b - int(is_truth[a:b].sum())
        if out[-1] and (squares + (m - a) ** 2 > SQUARES or rows >= ROWS):
            out.append([])
            squares = rows = 0
        squares, rows = squares + (m - a) ** 2, rows + b - a
        out[-1].append((ids[a:m], xyd[a:m, :2], xyd[a:m, 2], np.column_stack([ids[m:b], xyd[m:b]]), unit[a:m]))
    return [c for c in out if c], t.slice(whole).to_batches()
