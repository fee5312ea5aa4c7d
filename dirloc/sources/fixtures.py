"""The workloads' inputs, rebuilt from the given tables in whole numbers: signs, sightings of them, camera fixes.

Signs come from `part`, sightings from `lineitem`, camera fixes from `events`, points from `embeddings`. Places are
millimetres in a local plane, far from zero so that no operand is negative.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from dirloc.sources.tables import table

# For each kind of junction (crossing, roundabout, pair on both sides, facings at one spot, along a road)
# the offsets of its four signs in millimetres and their directions in degrees.
DX = (0, 12000, 0, -12000, 0, 20000, 0, -20000, 0, 8000, 60000, 68000, 0, 0, 60000, 60000, 0, 100000, 200000, 300000)
DY = (12000, 0, -12000, 0, 20000, 0, -20000, 0, 0, 0, 0, 0, 0, 0, 0, 0, 0, 0, 0, 0)
BASE = (0, 90, 180, 270, 0, 90, 180, 270, 90, 90, 270, 270, 0, 180, 90, 270, 90, 90, 90, 90)
KINDS = ("crossing", "roundabout", "both_sides", "one_spot", "along_road")
ORIGIN, SPACING = 10_000_000, 500_000
MIN_CONFIDENCE, MAX_DISTANCE = 80, 30


def _of(values: tuple[int, ...], i: Column) -> Column:
    return F.get(F.array(*[F.lit(v).cast("long") for v in values]), i.cast("int"))


def truths(spark: SparkSession, sf_dir: str, layout: str = "calm") -> DataFrame:
    """sign_id, sign_type, kind, x_mm, y_mm, dir."""
    k = table(spark, sf_dir, "part").select(F.col("p_partkey").cast("long").alias("sign_id"))
    k = k.select("sign_id", (F.col("sign_id") % 12).alias("sign_type"), F.expr("sign_id div 12 div 4").alias("junction"), F.expr("(sign_id div 12) % 4").alias("leg"))
    k = k.withColumn("kind", F.col("junction") % 5).withColumn("i", F.col("kind") * 4 + F.col("leg"))
    turn = (F.col("junction") * 37) % 90 if layout == "rough" else F.lit(0)
    return k.select(
        "sign_id",
        "sign_type",
        "kind",
        (ORIGIN + (F.col("junction") % 20) * SPACING + _of(DX, F.col("i"))).cast("long").alias("x_mm"),
        (ORIGIN + F.expr("junction div 20") * SPACING + _of(DY, F.col("i"))).cast("long").alias("y_mm"),
        ((_of(BASE, F.col("i")) + turn) % 360).cast("long").alias("dir"),
    )


def detections_raw(spark: SparkSession, sf_dir: str, layout: str = "calm") -> DataFrame:
    """id, sign_type, planted_sign, conf_pct, dist_m, trip_start, x_mm, y_mm, dir of every sighting."""
    li = table(spark, sf_dir, "lineitem").select(
        F.col("l_orderkey").alias("o"),
        F.col("l_linenumber").cast("long").alias("l"),
        F.col("l_partkey").alias("p"),
        F.col("l_suppkey").alias("s"),
        F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
        F.round(F.col("l_discount") * 100).cast("long").alias("disc"),
        F.col("l_quantity").cast("long").alias("qty"),
        F.col("l_shipdate").alias("ship"),
    )
    li = li.groupBy("o", "l", "p", "s").agg(*[F.min(c).alias(c) for c in ("cents", "disc", "qty", "ship")])
    li = li.withColumn("id", ((F.col("o") * 8 + F.col("l")) * 100_000 + F.col("p")) * 10_000 + F.col("s"))
    m = F.when(F.col("id") % 13 == 0, 3).otherwise(1) if layout == "rough" else F.lit(1)
    r = F.when(F.col("id") % 17 == 0, 3).otherwise(1) if layout == "rough" else F.lit(1)
    d = li.join(truths(spark, sf_dir, layout), F.col("p") == F.col("sign_id"))
    return d.select(
        "id",
        "sign_type",
        F.col("sign_id").alias("planted_sign"),
        (100 - 4 * F.col("disc")).alias("conf_pct"),
        F.col("qty").alias("dist_m"),
        F.date_trunc("month", F.col("ship").cast("timestamp")).alias("trip_start"),
        (F.col("x_mm") + m * ((F.col("o") * 7919 + F.col("l") * 104729 + F.col("s") * 31) % 8001 - 4000)).cast("long").alias("x_mm"),
        (F.col("y_mm") + m * ((F.col("o") * 6101 + F.col("l") * 15485 + F.col("s") * 977) % 8001 - 4000)).cast("long").alias("y_mm"),
        ((F.col("dir") + r * (F.col("cents") % 31 - 15) + 360) % 360).cast("long").alias("dir"),
    )


def corrections(raw: DataFrame) -> DataFrame:
    """id, removed, new_type: what an editor of the detections would have noted."""
    new = F.when(F.col("id") % 163 == 1, (F.col("sign_type") + 1) % 12)
    return raw.select("id", (F.col("id") % 45 == 0).alias("removed"), new.cast("long").alias("new_type")).where("removed or new_type is not null")


def detections(spark: SparkSession, sf_dir: str, layout: str = "calm", *, clean: bool = True) -> DataFrame:
    """Sightings after the confidence and distance filters and the corrections."""
    from dirloc.operators import prep

    raw = detections_raw(spark, sf_dir, layout)
    if not clean:
        return raw
    kept = prep.by_distance(prep.by_confidence(raw, MIN_CONFIDENCE), MAX_DISTANCE)
    return prep.apply_corrections(kept, corrections(kept))


def image_fixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Camera fixes: a user of `events` is a trip, along one of four axes."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))
    e = e.withColumn("seq", F.row_number().over(Window.partitionBy("user_id").orderBy("ts")).cast("long"))
    along, side, axis = F.col("seq") * 20_000, (F.col("k") - 50) * 40, F.col("user_id") % 4
    x = F.when(axis == 1, along).when(axis == 3, -along).otherwise(side)
    y = F.when(axis == 0, along).when(axis == 2, -along).otherwise(side)
    return e.select(
        F.col("event_id").alias("image_id"),
        F.col("user_id").alias("trip_id"),
        "ts",
        "seq",
        (ORIGIN + x).cast("long").alias("cam_x_mm"),
        (ORIGIN + y).cast("long").alias("cam_y_mm"),
        F.lit(26.0).alias("f35_mm"),
        F.lit(4000).alias("img_w"),
        F.lit(3000).alias("img_h"),
        (40 + (F.col("k") * 37) % 160).cast("long").alias("box_h_px"),
        F.col("event_type").alias("sign_type"),
    )


def embedding_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points of real coordinates: id, sign_type, x, y, dir."""
    e = F.col("embedding")
    angle = F.degrees(F.atan2(e[3].cast("double"), e[2].cast("double")))
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("label").cast("long").alias("sign_type"), e[0].cast("double").alias("x"), e[1].cast("double").alias("y"), F.pmod(angle, F.lit(360)).alias("dir"))
