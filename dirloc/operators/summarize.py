"""From clusters to predictions: a place and a direction for each; wind roses."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.functions import angles


#: Columns of a sighting that predictions are made of.
USED = ["x_mm", "y_mm", "dir"]


def main_sector(df: DataFrame, keys: list[str], n: int = angles.SECTORS, dir: str = "dir") -> DataFrame:
    """(keys, sector, n_points, ...): the fullest sector of each group, of equals the first. Two partial aggregations."""
    counts = df.groupBy(*keys, angles.sector(dir, n).cast("long").alias("sector")).agg(F.count("*").alias("_n"))
    return counts.groupBy(*keys).agg(F.max_by("sector", F.struct(F.col("_n"), -F.col("sector"))).alias("sector"), F.sum("_n").alias("n_points"))


def centre(df: DataFrame, keys: list[str], *, stderr: bool = False) -> DataFrame:
    """(keys, x_mm, y_mm): the mean of the places; sums of whole numbers do not depend on their order."""
    agg = [(F.sum(c) / F.count("*")).alias(c) for c in ("x_mm", "y_mm")]
    if stderr:
        agg += [(F.stddev_samp(c) / F.sqrt(F.count("*"))).alias(f"{c}_stderr") for c in ("x_mm", "y_mm")]
    return df.groupBy(*keys).agg(*agg)


def circular_mean(dir: str) -> Column:
    return F.pmod(F.degrees(F.atan2(F.sum(F.sin(F.radians(F.col(dir)))), F.sum(F.cos(F.radians(F.col(dir)))))), F.lit(360))


def predict(labels: DataFrame, det: DataFrame | None = None, *, n_sectors: int = angles.SECTORS, direction: str = "sector") -> DataFrame:
    """(cluster_id, sign_type, x_mm, y_mm, dir, n_points) of each cluster; without `det`, labels carry the columns USED.

    The sector counts carry the sums of the places, so the sightings are shuffled once. `direction`: "sector" (the
    middle of the fullest), "circmean", or "mode" (the most frequent whole direction, of equals the least).
    """
    d = labels.where("cluster_id is not null")
    if det is not None:
        d = d.select("id", "cluster_id").join(det.select("id", "sign_type", "x_mm", "y_mm", "dir"), "id")
    if direction == "circmean":
        return d.groupBy("cluster_id", "sign_type").agg((F.sum("x_mm") / F.count("*")).alias("x_mm"), (F.sum("y_mm") / F.count("*")).alias("y_mm"), circular_mean("dir").alias("dir"), F.count("*").alias("n_points"))
    bin_ = angles.sector("dir", n_sectors).cast("long") if direction == "sector" else F.col("dir").cast("long")
    parts = d.groupBy("cluster_id", "sign_type", bin_.alias("bin")).agg(F.count("*").alias("k"), F.sum("x_mm").alias("sx"), F.sum("y_mm").alias("sy"))
    whole = parts.groupBy("cluster_id", "sign_type").agg((F.sum("sx") / F.sum("k")).alias("x_mm"), (F.sum("sy") / F.sum("k")).alias("y_mm"), F.max_by("bin", F.struct(F.col("k"), -F.col("bin"))).alias("bin"), F.sum("k").alias("n_points"))
    value = angles.sector_mid(F.col("bin"), n_sectors) if direction == "sector" else F.col("bin").cast("double")
    return whole.select("cluster_id", "sign_type", "x_mm", "y_mm", value.cast("double").alias("dir"), "n_points")


def wind_rose(df: DataFrame, keys: list[str], n: int = angles.SECTORS, *, dense: bool = True, dir: str = "dir") -> DataFrame:
    """(keys, sector, n): detections in each sector; `dense` fills in the empty ones."""
    counts = df.groupBy(*keys, angles.sector(dir, n).cast("long").alias("sector")).agg(F.count("*").alias("n"))
    if not dense:
        return counts
    rose = counts.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("sector", "n"))).alias("m"))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long"))).alias("sector")
    return rose.select(*keys, "m", every).select(*keys, "sector", F.coalesce(F.try_element_at("m", F.col("sector")), F.lit(0)).alias("n"))
