"""Cleaning of detections: thresholds, manual corrections, what each step leaves."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def by_confidence(df: DataFrame, least: float, column: str = "conf_pct") -> DataFrame:
    return df.where(F.col(column) >= least)


def by_distance(df: DataFrame, most: float, column: str = "dist_m") -> DataFrame:
    return df.where(F.col(column) <= most)


def apply_corrections(df: DataFrame, corrections: DataFrame) -> DataFrame:
    """Drops the removed detections, re-types others; a removal outweighs a new type. Corrections may be many."""
    c = corrections.groupBy(F.col("id").alias("_id")).agg(F.max("removed").alias("_removed"), F.max("new_type").alias("_type"))
    out = df.join(c, F.col("id") == F.col("_id"), "left").where(~F.coalesce("_removed", F.lit(False)))
    return out.select(*[F.coalesce("_type", "sign_type").alias("sign_type") if n == "sign_type" else n for n in df.columns])


def funnel(raw: DataFrame, corrections: DataFrame, *, least: float = 80, most: float = 30) -> DataFrame:
    """(stage, n): rows that are left after each step of cleaning, and rows that a correction re-typed; one pass."""
    c = corrections.groupBy(F.col("id").alias("_id")).agg(F.max("removed").alias("_removed"), F.max("new_type").alias("_type"))
    near = (F.col("conf_pct") >= least) & (F.col("dist_m") <= most)
    gone = F.coalesce("_removed", F.lit(False))
    n = raw.join(c, F.col("id") == F.col("_id"), "left").agg(
        F.count("*").alias("raw"),
        F.count_if(F.col("conf_pct") >= least).alias("confident"),
        F.count_if(near).alias("near"),
        F.count_if(near & ~gone).alias("corrected"),
        F.count_if(near & ~gone & F.col("_type").isNotNull()).alias("retyped"),
    )
    return n.unpivot([], ["raw", "confident", "near", "corrected", "retyped"], "stage", "n")


def sweep(df: DataFrame, column: str, thresholds: list[int], keep: str) -> DataFrame:
    """(threshold, n): rows that each threshold would keep ("least" or "most"), in one pass."""
    test = (lambda t: F.col(column) >= t) if keep == "least" else (lambda t: F.col(column) <= t)
    n = df.agg(*[F.count_if(test(t)).alias(str(t)) for t in thresholds])
    return n.unpivot([], [str(t) for t in thresholds], "threshold", "n").select(F.col("threshold").cast("long").alias("threshold"), "n")
