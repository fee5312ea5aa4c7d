"""Live ingestion: detections as a stream, counts, trips, and clusters that grow as sightings arrive."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dirloc.operators import components, grid
from dirloc.plans import lineage


def read(spark: SparkSession, folder: str, schema: T.StructType, *, glob: str | None = None, files_per_batch: int | None = None) -> DataFrame:
    """Parquet files as they arrive."""
    r = spark.readStream.schema(schema)
    if glob:
        r = r.option("pathGlobFilter", glob)
    if files_per_batch:
        r = r.option("maxFilesPerTrigger", files_per_batch)
    return r.parquet(folder)


def demo(spark: SparkSession, rows_per_second: int = 10) -> DataFrame:
    """Sightings made up at a steady rate, to try a query with."""
    r = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    v = F.col("value")
    return r.select(v.alias("id"), (v % 12).alias("sign_type"), F.col("timestamp").alias("ts"), ((v * 7919) % 100_000).alias("x_mm"), ((v * 6101) % 100_000).alias("y_mm"), ((v * 31) % 360).alias("dir"))


def once(events: DataFrame, *, id: str = "event_id", ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Each id once; rows later than `late` go."""
    return events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late).dropDuplicatesWithinWatermark([id])


def type_counts(events: DataFrame, window: str, slide: str | None = None, *, by: str = "event_type", ts: str = "ts", late: str | None = None) -> DataFrame:
    """(start, end, type, n) in tumbling windows, or in sliding ones; batch and stream alike."""
    e = events.withColumn(ts, F.col(ts).cast("timestamp"))
    e = e.withWatermark(ts, late) if late else e
    n = e.groupBy(F.window(ts, window, slide) if slide else F.window(ts, window), by).agg(F.count("*").alias("n"))
    return n.select(F.col("window.start").alias("start"), F.col("window.end").alias("end"), by, "n")


def trip_sessions(events: DataFrame, gap: str, *, by: str = "user_id", ts: str = "ts", late: str | None = None) -> DataFrame:
    """(start, end, trip key, n): rows with no pause of `gap` between them are a trip."""
    e = events.withColumn(ts, F.col(ts).cast("timestamp"))
    e = e.withWatermark(ts, late) if late else e
    n = e.groupBy(F.session_window(ts, gap), by).agg(F.count("*").alias("n"))
    return n.select(F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), by, "n")


def lateness(events: DataFrame, watermark: Column, ts: str = "ts") -> DataFrame:
    """How many rows of a batch came after the watermark; for foreachBatch."""
    return events.agg(F.count("*").alias("n"), F.count_if(F.col(ts) < watermark).alias("late"))


def with_truth(events: DataFrame, truth: DataFrame, max_dist: float = 15.0) -> DataFrame:
    """Streamed sightings with the surveyed signs near them (a join of a stream with a table)."""
    return grid.near(events.select("id", "sign_type", "x_mm", "y_mm", "dir"), truth.select("sign_id", "sign_type", "x_mm", "y_mm", "dir"), keys=["sign_type"], coords=["x_mm", "y_mm"], eps=max_dist * 1000)


class Clusters:
    """Clusters of a growing set of sightings, min_pts = 2: new ones only ever join or merge clusters.

    A batch meets itself and, through its grid cells, the sightings before it; the components of those links, over the
    clusters' names, merge. Each batch writes a new version of the table and then names it current, so a batch that
    runs again after a failure starts from the same version.
    """

    SCHEMA = "id long, sign_type long, x_mm long, y_mm long, dir long, cluster_id long, alone boolean"

    def __init__(self, spark: SparkSession, folder: str, eps: float, *, residual: grid.Residual | None = None, ring: tuple[str, float] | None = None):
        self.spark, self.folder, self.eps, self.residual, self.ring = spark, folder, eps * 1000, residual, ring

    def _at(self, batch: int) -> str:
        return f"{self.folder}/batch={batch}"

    def _exists(self, path: str) -> bool:
        at = self.spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(at)

    def table(self, batch: int) -> DataFrame:
        """The version that a batch wrote; before batch 0 there is none. A version that should be there and is not raises."""
        if batch < 0:
            return self.spark.createDataFrame([], self.SCHEMA)
        if not self._exists(self._at(batch)):
            raise FileNotFoundError(f"{self._at(batch)}: no version of that batch; batches are added one after another from 0")
        return self.spark.read.schema(self.SCHEMA).parquet(self._at(batch))

    def labels(self, batch: int) -> DataFrame:
        return self.table(batch).select("id", "sign_type", F.when(~F.col("alone"), F.col("cluster_id")).alias("cluster_id"))

    def add(self, new: DataFrame, batch: int) -> None:
        """For foreachBatch."""
        before = self.table(batch - 1)
        new = lineage.cut(new.select("id", "sign_type", "x_mm", "y_mm", "dir").dropDuplicates(["id"]).join(before.select("id"), "id", "left_anti").withColumn("cluster_id", F.col("id")).withColumn("alone", F.lit(True)))
        # old sightings in cells next to new ones
        size = self.eps
        cell = [F.floor(F.col(c) / float(size)).cast("long") for c in ("x_mm", "y_mm")]
        around = F.explode(F.array(*[F.struct((cell[0] + i).alias("cx"), (cell[1] + j).alias("cy")) for i in (-1, 0, 1) for j in (-1, 0, 1)])).alias("c")
        touched = new.select("sign_type", around).select("sign_type", "c.cx", "c.cy").distinct()
        old = before.withColumn("cx", cell[0]).withColumn("cy", cell[1]).join(touched, ["sign_type", "cx", "cy"], "left_semi").drop("cx", "cy")
        edges = grid.pairs(old.unionByName(new), keys=["sign_type"], coords=["x_mm", "y_mm"], eps=self.eps, residual=self.residual, ring=self.ring)
        names = lineage.cut(old.unionByName(new).select("id", "cluster_id"))
        linked = lineage.cut(edges.join(names.select(F.col("id").alias("a"), F.col("cluster_id").alias("ca")), "a").join(names.select(F.col("id").alias("b"), F.col("cluster_id").alias("cb")), "b").select("ca", "cb"))
        joined = components.label(linked, "ca", "cb").select(F.col("vertex").alias("cluster_id"), "component")
        met = linked.select("ca").union(linked.select("cb")).distinct().select(F.col("ca").alias("cluster_id"), F.lit(False).alias("met"))
        out = before.unionByName(new).join(joined, "cluster_id", "left").join(met, "cluster_id", "left")
        out = out.select("id", "sign_type", "x_mm", "y_mm", "dir", F.coalesce("component", "cluster_id").alias("cluster_id"), (F.col("alone") & F.coalesce("met", F.lit(True))).alias("alone"))
        out.write.mode("overwrite").parquet(self._at(batch))
        if batch > 1 and self._exists(self._at(batch - 2)):  # the version before stays, for a batch that runs again
            lineage.delete(self.spark, self._at(batch - 2))
