"""Density clustering of directions alone, without pairs: gaps and islands over the directions of a group.

Directions are whole hundredths of a degree, so a group has at most 36,000 different ones however many rows it holds.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

TURN = 36_000


def centi(direction: Column) -> Column:
    return F.pmod(F.round(direction * 100).cast("long"), F.lit(TURN))


def islands(df: DataFrame, keys: list[str], dir: str = "dir", *, radius: float, min_pts: int, circular: bool, id: str = "id", carry: list[str] | None = None) -> DataFrame:
    """(id, keys, carry, arc_id): clusters of directions within each group; noise has none. `arc_id` is the least core id."""
    r = round(radius * 100)
    more = [c for c in carry or [] if c not in (*keys, id)]
    rows = df.select(*keys, id, *[F.col(c).alias(f"_more_{c}") for c in more], centi(F.col(dir)).alias("d"))
    bins = rows.groupBy(*keys, "d").agg(F.count("*").alias("w"), F.min(id).alias("low"))
    if circular and 2 * r >= TURN:
        all_ = Window.partitionBy(*keys)
        named = bins.withColumn("arc_id", F.when(F.sum("w").over(all_) >= min_pts, F.min("low").over(all_)))
    else:
        named = _islands(bins, keys, r, min_pts, circular)
    told = named.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("d").alias("_d"), "arc_id")
    return rows.join(told, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys] + [F.col("d") == F.col("_d")]).select(id, *keys, *[F.col(f"_more_{c}").alias(c) for c in more], "arc_id")


def _turned(bins: DataFrame, circular: bool) -> DataFrame:
    """With copies a turn before and after, of which only copy 0 counts in the end."""
    turns = (-1, 0, 1) if circular else (0,)
    return bins.withColumn("turn", F.explode(F.array(*map(F.lit, turns)))).withColumn("at", F.col("d") + F.col("turn") * TURN)


def _islands(bins: DataFrame, keys: list[str], r: int, min_pts: int, circular: bool) -> DataFrame:
    near = Window.partitionBy(*keys).orderBy("at").rangeBetween(-r, r)
    b = _turned(bins, circular).withColumn("near", F.sum("w").over(near)).where("turn = 0").withColumn("core", F.col("near") >= min_pts)
    # islands of core directions on the line
    order = Window.partitionBy(*keys).orderBy("d")
    core = b.where("core").withColumn("new", F.coalesce((F.col("d") - F.lag("d").over(order) > r).cast("int"), F.lit(1)))
    core = core.withColumn("island", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    if circular:  # the last island goes on past north into the first
        all_ = Window.partitionBy(*keys)
        wraps = F.min("d").over(all_) + TURN - F.max("d").over(all_) <= r
        core = core.withColumn("island", F.when(wraps & (F.col("island") == F.max("island").over(all_)), F.lit(1)).otherwise(F.col("island")))
    core = core.withColumn("arc_id", F.min("low").over(Window.partitionBy(*keys, "island"))).select(*keys, "d", "arc_id")
    if min_pts <= 2:  # whoever has a neighbour is core
        out = b.select(*keys, "d").alias("b")
        c = core.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("d").alias("_d"), "arc_id")
        return out.join(c, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys] + [F.col("d") == F.col("_d")], "left").select(*keys, "d", "arc_id")
    # others join the arc with the least name among the core directions in reach
    c = core.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("d").alias("_d"), "arc_id")
    told = b.join(c, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys] + [F.col("d") == F.col("_d")], "left").select(*keys, "d", "arc_id")
    line = _turned(told, circular).withColumn("near", F.min("arc_id").over(near)).where("turn = 0")
    return line.select(*keys, "d", F.coalesce("arc_id", "near").alias("arc_id"))
