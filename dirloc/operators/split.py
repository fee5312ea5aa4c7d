"""Splitting types into training, validation and test parts that lie apart."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dirloc.operators import density
from dirloc.operators import regions as apart
from dirloc.plans.lineage import cut

SPLITS = ("train", "validation", "test")
RATIOS = (0.6, 0.2, 0.2)


def regions(det: DataFrame, truth: DataFrame, gap_m: float) -> DataFrame:
    """(id, is_truth, sign_type, component): what lies within `gap_m` of each other, step by step, is one region."""
    both = det.select("id", "sign_type", "x_mm", "y_mm", F.lit(False).alias("is_truth")).unionByName(truth.select((-F.col("sign_id") - 1).alias("id"), "sign_type", "x_mm", "y_mm", F.lit(True).alias("is_truth")))
    named, rest = apart.apart(both.drop("is_truth"), gap_m)
    rest = cut(rest)
    if not rest.isEmpty():
        named = named.unionByName(density.dbscan(rest, ["x_mm", "y_mm"], gap_m * 1000, 1).select("id", "sign_type", F.col("cluster_id").alias("component")))
    is_truth = F.col("id") < 0
    return named.select(F.when(is_truth, -F.col("id") - 1).otherwise(F.col("id")).alias("id"), is_truth.alias("is_truth"), "sign_type", "component")


def by_separation(det: DataFrame, truth: DataFrame, *, gap_m: float = 50, ratios: tuple[float, float, float] = RATIOS, seed: int = 0) -> DataFrame:
    """(id, is_truth, sign_type, component, split) of detections and truths.

    Within a type, what lies within `gap_m` of each other stays together; these regions fill the parts in an order of
    hashes, by the middle of their share of the type's truths.
    """
    rows = cut(regions(det, truth, gap_m))
    sizes = rows.groupBy("sign_type", "component").agg(F.sum(F.col("is_truth").cast("long")).alias("n"))
    order = Window.partitionBy("sign_type").orderBy(F.md5(F.concat_ws(":", F.col("component").cast("string"), F.lit(str(seed)))), "component")
    upto = F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0))
    share = (upto - F.col("n") / 2) / F.nullif(F.sum("n").over(Window.partitionBy("sign_type")), F.lit(0))
    part = F.when(F.coalesce(share, F.lit(0.0)) < ratios[0], SPLITS[0]).when(share < ratios[0] + ratios[1], SPLITS[1]).otherwise(SPLITS[2])
    dealt = sizes.withColumn("split", part).select("sign_type", "component", "split")
    return rows.join(dealt, ["sign_type", "component"]).select("id", "is_truth", "sign_type", "component", "split")


def report(splits: DataFrame) -> DataFrame:
    """(sign_type, split, n_truth, n_points), with totals where sign_type or split is null."""
    return splits.cube("sign_type", "split").agg(F.sum(F.col("is_truth").cast("long")).alias("n_truth"), F.sum((~F.col("is_truth")).cast("long")).alias("n_points"))


def table(splits: DataFrame) -> DataFrame:
    """A row for each type with its truths and detections in each part side by side."""
    counts = [F.sum(F.col("is_truth").cast("long")).alias("truth"), F.sum((~F.col("is_truth")).cast("long")).alias("points")]
    return splits.groupBy("sign_type").pivot("split", list(SPLITS)).agg(*counts).na.fill(0)


def violations(splits: DataFrame, det: DataFrame, truth: DataFrame, *, gap_m: float = 50) -> DataFrame:
    """(sign_type, component, n_splits, n_truth, n_points) of regions that are dealt over several parts; there should be none.

    Regions are found anew, of detections and truths together, so a truth in another part than its detections shows.
    """
    own = splits.select("id", "is_truth", "split")
    rows = regions(det, truth, gap_m).join(own, ["id", "is_truth"])
    found = rows.groupBy("sign_type", "component").agg(F.countDistinct("split").alias("n_splits"), F.sum(F.col("is_truth").cast("long")).alias("n_truth"), F.sum((~F.col("is_truth")).cast("long")).alias("n_points"))
    return found.where("n_splits > 1")
