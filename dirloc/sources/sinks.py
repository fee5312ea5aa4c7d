"""Writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.functions.geo import to_latlon


def write(df: DataFrame, path: str, by: str = "sign_type") -> None:
    """Parquet, a folder for each type; the rows of a type are spread by hash over files as they come."""
    df.write.mode("overwrite").partitionBy(by).parquet(path)


def geojson(predictions: DataFrame, path: str, *, lat0: float, lon0: float) -> None:
    """A GeoJSON feature on each line."""
    lat, lon = to_latlon(F.col("x_mm"), F.col("y_mm"), lat0, lon0)
    point = F.struct(F.lit("Point").alias("type"), F.array(lon, lat).alias("coordinates"))
    rest = F.struct(*[F.col(c) for c in predictions.columns if c not in ("x_mm", "y_mm")])
    predictions.select(F.to_json(F.struct(F.lit("Feature").alias("type"), point.alias("geometry"), rest.alias("properties")))).write.mode("overwrite").text(path)
