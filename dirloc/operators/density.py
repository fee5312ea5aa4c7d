"""Density clustering of rows in any number of dimensions, type by type.

Rows at one place are one weighted point, so a parked camera costs a point. A point is core if it and the points within
reach weigh `min_pts`; clusters are the components of core points in reach of each other, named by the least row id
among their core points; a point that is not core joins the reachable core cluster with the least name; others are
noise, with a null cluster. Reach includes its bound.

Points lie in cells so small that a cell's points are all within reach of each other. A cell that weighs `min_pts` has
only core points; only in lighter cells, of fewer points than that, are neighbours counted. The graph whose components
are the clusters has a vertex for each cell with a core point, and an edge for two cells with core points in reach: its
size goes with the number of cells, however many rows lie in one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.operators import components
from dirloc.operators.cells import Cells
from dirloc.plans.lineage import cut
from dirloc.plans.metrics import Metrics


def dbscan(df: DataFrame, coords: list[str], eps: float, min_pts: int, *, keys: list[str] | None = None, id: str = "id", circle: tuple[str, float] | None = None, metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    """(id, keys, place, carry, cluster_id, is_core); `carry` are further columns of the rows.

    `circle` names a direction in degrees and the radius of the circle on which it counts as a point; distances then are
    over place and circle together. Rows with a null in their place are noise. `metrics` gets counts of what was met.
    """
    keys = ["sign_type"] if keys is None else keys
    grid = Cells(tuple(coords), float(eps), circle)
    place = grid.place
    columns = list(dict.fromkeys([id, *keys, *place, *(carry or [])]))
    known = F.lit(True)
    for c in place:
        known = known & F.col(c).isNotNull()
    points = df.where(known).groupBy(*keys, *place).agg(F.min(id).alias("p"), F.count("*").alias("w"))
    points = cut(points.select("*", *grid.at()))
    boxes = cut(points.groupBy(*keys, *grid.names).agg(F.min("p").alias("cell"), F.count("*").alias("m"), F.sum("w").alias("w")))
    pairs = cut(grid.beside(boxes, keys))
    held = [F.col(k).alias(f"_{k}") for k in [*keys, *grid.names]]
    same = [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in [*keys, *grid.names]]
    within = cut(points.join(boxes.select(*held, "cell", F.col("w").alias("box")), same).select("cell", "p", "w", "box", *place))
    if min_pts <= 2:
        links = cut(grid.linked(pairs, within))
        ends = links.select(F.col("a").alias("cell")).union(links.select("b")).distinct()
        core = boxes.where("w >= 2").select("cell").union(ends).distinct() if min_pts == 2 else boxes.select("cell")
        heads, border = core.withColumn("head", F.col("cell")), None
    else:
        light = cut(within.where(F.col("box") < min_pts))
        near = _around(grid, pairs, within, light)
        more = near.groupBy(F.col("a_p").alias("p")).agg(F.sum("b_w").alias("near"))
        dense = within.where(F.col("box") >= min_pts).select("p")
        core = cut(light.join(more, "p", "left").where(F.col("box") + F.coalesce("near", F.lit(0)) >= min_pts).select("p").union(dense))
        cored = cut(within.join(core, "p", "left_semi"))
        heads = cored.groupBy("cell").agg(F.min("p").alias("head"), F.count("*").alias("m"))
        size = lambda s: heads.select(F.col("cell").alias(s), F.col("m").alias(f"m{s}"))
        links = cut(grid.linked(pairs.select("a", "b").join(size("a"), "a").join(size("b"), "b"), cored))
        heads = heads.select("cell", "head")
        border = light.join(core, "p", "left_anti")
    if metrics:
        metrics.count(rows=df, points=points, cells=boxes, cell_pairs=pairs, links=links)
    named = components.label(links)
    boxed = heads.join(named, F.col("cell") == F.col("vertex"), "left").select("cell", "head", F.coalesce("component", "cell").alias("component"))
    told = boxed.select("cell", F.col("component").alias("cluster_id")) if border is None else None
    if border is None:
        named = boxes.join(told, "cell", "left").select(*held, "cluster_id")
        out = df.select(*columns, *grid.at()).join(named, same, "left")
        return out.select(*columns, F.when(known, F.col("cluster_id")).alias("cluster_id"), (known & F.col("cluster_id").isNotNull()).alias("is_core"))
    boxed = cut(boxed)
    names = boxed.groupBy("component").agg(F.min("head").alias("cluster_id"))
    told = cut(boxed.join(names, "component").select("cell", "cluster_id"))
    sure = cored.select("p", "cell").join(told, "cell").select("p", "cluster_id", F.lit(True).alias("is_core"))
    own = border.select("p", "cell").join(told, "cell").select("p", "cluster_id")
    beside = _around(grid, pairs, cored, border).select(F.col("a_p").alias("p"), F.col("b").alias("cell")).join(told, "cell").select("p", "cluster_id")
    joined = own.union(beside).groupBy("p").agg(F.min("cluster_id").alias("cluster_id")).select("p", "cluster_id", F.lit(False).alias("is_core"))
    there = points.join(sure.union(joined), "p").select(*[F.col(c).alias(f"_{c}") for c in [*keys, *place]], "cluster_id", "is_core")
    on = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in [*keys, *place]]
    return df.select(*columns).join(there, on, "left").select(*columns, "cluster_id", F.coalesce("is_core", F.lit(False)).alias("is_core"))


def _around(grid: Cells, pairs: DataFrame, points: DataFrame, few: DataFrame) -> DataFrame:
    """Pairs (a, a_p, b, b_p, b_w, ...) of a point of `few` and one of `points` in reach in another cell; `few` has less
    than `min_pts` points in a cell, so there are a few pairs for each of `points`."""
    both = pairs.select("a", "b").union(pairs.select("b", "a"))
    one = few.select(F.col("cell").alias("a"), F.col("p").alias("a_p"), *[F.col(c).alias(f"a_{c}") for c in grid.place])
    other = points.select(F.col("cell").alias("b"), F.col("p").alias("b_p"), F.col("w").alias("b_w"), *[F.col(c).alias(f"b_{c}") for c in grid.place])
    d2 = grid.square()(lambda c: F.col(f"a_{c}"), lambda c: F.col(f"b_{c}"))
    return both.join(one, "a").join(other, "b").where(d2 <= F.lit(grid.eps**2))
