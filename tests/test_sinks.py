"""What is written can be read; streams joined with tables, counted as late, made up."""

import json

from pyspark.sql import functions as F

from dirloc.functions import geo
from dirloc.operators import grid
from dirloc.plans import metrics
from dirloc.sources import fixtures, sinks
from dirloc.streaming import live


def test_parquet_by_type(spark, sf, tmp_path):
    t = fixtures.truths(spark, sf)
    sinks.write(t, f"file://{tmp_path}/signs")
    back = spark.read.parquet(f"file://{tmp_path}/signs").select(*[F.col(c).cast(k).alias(c) for c, k in t.dtypes])
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, t.collect()))


def test_geojson(spark, tmp_path):
    p = spark.createDataFrame([(5, 1000.0, 2000.0, 90.0)], "cluster_id long, x_mm double, y_mm double, dir double")
    sinks.geojson(p, f"file://{tmp_path}/signs", lat0=57.0, lon0=10.0)
    got = json.loads(spark.read.text(f"file://{tmp_path}/signs").first()[0])
    lon, lat = got["geometry"]["coordinates"]
    assert got["type"] == "Feature" and got["properties"] == {"cluster_id": 5, "dir": 90.0}
    x, y = spark.range(1).select(*geo.to_plane(F.lit(lat), F.lit(lon), 57.0, 10.0)).first()
    assert (x, y) == (1000, 2000)


def test_stream_joined_with_truth(spark, sf, tmp_path):
    det, truth = fixtures.detections(spark, sf).select("id", "sign_type", "x_mm", "y_mm", "dir"), fixtures.truths(spark, sf)
    det.write.parquet(f"{tmp_path}/in")
    s = live.with_truth(live.read(spark, f"{tmp_path}/in", det.schema, files_per_batch=1), truth)
    q = s.select("l_id", "r_sign_id").writeStream.format("memory").queryName("near_truth").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    want = grid.near(det, truth.select("sign_id", "sign_type", "x_mm", "y_mm", "dir"), keys=["sign_type"], coords=["x_mm", "y_mm"], eps=15_000).select("l_id", "r_sign_id")
    assert sorted(map(tuple, spark.table("near_truth").collect())) == sorted(map(tuple, want.collect()))


def test_lateness_and_made_up_sightings(spark):
    e = spark.createDataFrame([(1,), (5,), (9,)], "s long").select(F.timestamp_seconds("s").alias("ts"))
    assert tuple(live.lateness(e, F.timestamp_seconds(F.lit(5))).first()) == (3, 1)
    assert live.demo(spark).isStreaming and set(live.demo(spark).columns) == {"id", "sign_type", "ts", "x_mm", "y_mm", "dir"}


def test_shuffles_are_counted(spark):
    df = spark.range(10).groupBy((F.col("id") % 3).alias("k")).count()
    assert metrics.exchanges(df) == 1
    m = metrics.Metrics()
    assert m.timed("rows", m.capture(spark.range(10), "made").collect) and m.rows() == {"made": 10} and m.seconds["rows"] > 0
