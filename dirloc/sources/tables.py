"""Reading the given tables, and checks of the five-part detection tuple."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DETECTION = {"id": "bigint", "sign_type": "bigint", "x_mm": "bigint", "y_mm": "bigint", "dir": "double"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def validate(df: DataFrame, *, on_bad: str = "fail") -> DataFrame:
    """Detections with directions in [0, 360). Null or non-finite values fail, or with on_bad="drop" the row goes."""
    missing = set(DETECTION) - set(df.columns)
    if missing:
        raise ValueError(f"missing columns: {sorted(missing)}")
    good = F.lit(True)
    for c in DETECTION:
        good = good & F.col(c).isNotNull()
    good = good & ~F.isnan(F.col("dir").cast("double")) & (F.abs(F.col("dir").cast("double")) < float("inf"))
    turned = df.withColumn("dir", F.pmod(F.col("dir"), F.lit(360)))
    if on_bad == "drop":
        return turned.where(good)
    return turned.withColumn("id", F.when(good, F.col("id")).otherwise(F.raise_error(F.lit("a detection has a null or non-finite value")).cast("bigint")))


def csv(spark: SparkSession, path: str, schema: str) -> DataFrame:
    """Truths or corrections from CSV with a header."""
    return spark.read.schema(schema).option("header", True).csv(path)


def json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)
