"""Places: the local plane, headings of a camera, and where a detected object stands."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dirloc.functions.angles import normal

EARTH_M = 6_371_008.8
#: Width of a full-frame image, to which 35 mm equivalent focal lengths refer.
FRAME_MM = 36.0


def to_plane(lat: Column, lon: Column, lat0: float, lon0: float) -> tuple[Column, Column]:
    """East and north of a reference, in whole millimetres; fit for one city."""
    k = EARTH_M * 1000 * math.pi / 180
    return F.round((lon - lon0) * (k * math.cos(math.radians(lat0)))).cast("long"), F.round((lat - lat0) * k).cast("long")


def to_latlon(x_mm: Column, y_mm: Column, lat0: float, lon0: float) -> tuple[Column, Column]:
    k = EARTH_M * 1000 * math.pi / 180
    return y_mm / k + lat0, x_mm / (k * math.cos(math.radians(lat0))) + lon0


def haversine(lat1: Column, lon1: Column, lat2: Column, lon2: Column) -> Column:
    """Metres along the great circle."""
    s = lambda d: F.pow(F.sin(F.radians(d) / 2), 2)
    return 2 * EARTH_M * F.asin(F.sqrt(s(lat2 - lat1) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * s(lon2 - lon1)))


def bearing(dx: Column, dy: Column) -> Column:
    """Compass direction of a step; null for none."""
    return F.when((dx != 0) | (dy != 0), normal(F.degrees(F.atan2(dx.cast("double"), dy.cast("double")))))


def heading(fixes: DataFrame, *, trip: str = "trip_id", order: str = "ts", x: str = "cam_x_mm", y: str = "cam_y_mm", first: str | None = "lead", still: str | None = "carry", max_gap_s: float | None = None) -> DataFrame:
    """With `heading`: the direction from a trip's fix before to this one.

    A trip's first fix has none, or with first="lead" that of the next step. A camera that has not moved has none, or
    with still="carry" the last that it had. Fixes over `max_gap_s` apart make no step and carry nothing: what follows
    begins anew, like a trip.
    """
    w = Window.partitionBy(trip).orderBy(order)
    if max_gap_s is not None:
        seconds = F.unix_micros(F.col(order).cast("timestamp")) / 1e6
        fixes = fixes.withColumn("_pause", F.coalesce((seconds - F.lag(seconds).over(w) > max_gap_s).cast("int"), F.lit(0)))
        fixes = fixes.withColumn("_part", F.sum("_pause").over(w.rowsBetween(Window.unboundedPreceding, 0)))
        w = Window.partitionBy(trip, "_part").orderBy(order)
    out = fixes.withColumn("heading", bearing(F.col(x) - F.lag(x).over(w), F.col(y) - F.lag(y).over(w)))
    if still == "carry":
        out = out.withColumn("heading", F.coalesce("heading", F.last("heading", ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0))))
    if first == "lead":
        out = out.withColumn("heading", F.when(F.row_number().over(w) == 1, F.lead("heading").over(w)).otherwise(F.col("heading")))
    return out.drop("_pause", "_part")


def lens_distance(f35_mm: Column, img_w: Column, box_h_px: Column, real_h_m: float) -> Column:
    """Metres to an object of known height by its height in the image."""
    return f35_mm * img_w / FRAME_MM * real_h_m / box_h_px


def offset(x_mm: Column, y_mm: Column, direction: Column, dist_m: Column) -> tuple[Column, Column]:
    """The place `dist_m` from here in a direction, in whole millimetres."""
    return F.round(x_mm + 1000 * dist_m * F.sin(F.radians(direction))).cast("long"), F.round(y_mm + 1000 * dist_m * F.cos(F.radians(direction))).cast("long")


def pixel_error(dist_m: Column, error_px: Column, k: float) -> Column:
    """Metres by which a place is off if a box of height k / dist_m pixels is `error_px` too low."""
    return dist_m * error_px / (k / dist_m - error_px)


def asof_fix(detections: DataFrame, fixes: DataFrame, *, trip: str = "trip_id", ts: str = "ts", take: tuple[str, ...] = ("cam_x_mm", "cam_y_mm"), earlier: bool = False) -> DataFrame:
    """Detections with the values of their trip's latest fix at or before them, or with `earlier` before them, as `fix_<name>`."""
    a = detections.select(trip, ts, F.struct("*").alias("_d"), F.lit(None).cast(fixes.select(F.struct(*take)).schema[0].dataType).alias("_f"), F.lit(1).alias("_late"))
    b = fixes.select(trip, ts, F.lit(None).cast(a.schema["_d"].dataType).alias("_d"), F.struct(*take).alias("_f"), F.lit(0).alias("_late"))
    if earlier:
        w = Window.partitionBy(trip).orderBy(F.unix_micros(F.col(ts).cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    else:
        w = Window.partitionBy(trip).orderBy(ts, "_late").rowsBetween(Window.unboundedPreceding, 0)
    met = a.unionByName(b).withColumn("_f", F.last("_f", ignorenulls=True).over(w)).where("_d is not null")
    return met.select("_d.*", *[F.col("_f")[c].alias(f"fix_{c}") for c in take])
