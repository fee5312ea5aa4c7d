"""How many trips are needed: accuracy with only the oldest trips of each cluster."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dirloc.functions import angles
from dirloc.operators import approaches, evaluate, local, regions, summarize
from dirloc.plans.lineage import cut, settle


#: What makes a trip.
TRIP = ("trip_start",)


def assign(fixes: DataFrame, gap_s: float, *, camera: str = "trip_id", ts: str = "ts") -> DataFrame:
    """With `trip`: a camera's fixes in a row with no gap over `gap_s` seconds, numbered from 1."""
    w = Window.partitionBy(camera).orderBy(ts)
    seconds = F.unix_micros(F.col(ts).cast("timestamp")) / 1e6
    return fixes.withColumn("trip", F.sum(F.coalesce((seconds - F.lag(seconds).over(w) > gap_s).cast("long"), F.lit(1))).over(w.rowsBetween(Window.unboundedPreceding, 0)))


def intervals(fixes: DataFrame, gap_s: float, *, camera: str = "trip_id", ts: str = "ts") -> DataFrame:
    """(camera, trip, start, end) of each trip."""
    return assign(fixes, gap_s, camera=camera, ts=ts).groupBy(camera, "trip").agg(F.min(ts).alias("start"), F.max(ts).alias("end"))


def within(points: DataFrame, spans: DataFrame, *, ts: str = "ts", start: str = "start", end: str = "end", bucket_s: int = 3600) -> DataFrame:
    """Rows of `points` with every row of `spans` whose time, bounds included, holds theirs; columns must differ.

    An equi-join on buckets of time: a span stands in each bucket that it touches, a point in one, so both meet once.
    """
    at = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (bucket_s * 1_000_000))
    wide = spans.withColumn("_bucket", F.explode(F.sequence(at(start), at(end))))
    return points.withColumn("_bucket", at(ts)).join(wide, "_bucket").where(F.col(ts).between(F.col(start), F.col(end))).drop("_bucket")


#: Kinds that are counted side by side in one pass.
SIDE_BY_SIDE = 64


def tally(points: DataFrame, spans: DataFrame, *, keys: list[str], kind: str, ts: str = "ts", start: str = "start", end: str = "end") -> DataFrame:
    """(keys, n, kinds) of each row of `spans` that holds a point, bounds included: how many, and of how many kinds.

    No point meets a span: what lies in a span is the running count at its end less the one before its start. The counts
    run over the different times, range by range, and the ranges' totals are added. Kinds are few; they are counted in a
    column each, in one pass for each SIDE_BY_SIDE of them. `keys` tell the spans apart. Nulls of time lie in no span, a
    null kind is none.
    """
    points = points.where(F.col(ts).isNotNull())
    names = sorted(r[0] for r in points.where(F.col(kind).isNotNull()).select(kind).distinct().collect())
    out = None
    for at in range(0, max(1, len(names)), SIDE_BY_SIDE):
        some = names[at : at + SIDE_BY_SIDE]
        columns = ["_all", *[f"_k{i}" for i in range(len(some))]]
        own = points.groupBy(F.col(ts).alias("_at")).agg(F.count("*").alias("_all"), *[F.count_if(F.col(kind) == F.lit(k)).alias(f"_k{i}") for i, k in enumerate(some)])
        ends = spans.select(F.col(start).alias("_at")).union(spans.select(end)).where("_at is not null").distinct()
        times = cut(own.unionByName(ends.select("_at", *[F.lit(0).cast("long").alias(c) for c in columns])).groupBy("_at").agg(*[F.sum(c).alias(c) for c in columns]).repartitionByRange("_at").withColumn("_range", F.spark_partition_id()))
        before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # over a row for each range
        base = times.groupBy("_range").agg(*[F.sum(c).alias(c) for c in columns]).select("_range", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"_b{c}") for c in columns])
        to = Window.partitionBy("_range").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0)
        run = cut(times.select("_at", "_range", *columns, *[F.sum(c).over(to).alias(f"_s{c}") for c in columns]).join(F.broadcast(base), "_range"))
        less = run.select(F.col("_at").alias(start), *[(F.col(f"_b{c}") + F.col(f"_s{c}") - F.col(c)).alias(f"_x{c}") for c in columns])
        most = run.select(F.col("_at").alias(end), *[(F.col(f"_b{c}") + F.col(f"_s{c}")).alias(f"_y{c}") for c in columns])
        held = [F.col(f"_y{c}") - F.col(f"_x{c}") for c in columns]
        kinds = F.lit(0).cast("long")
        for h in held[1:]:
            kinds = kinds + (h > 0).cast("long")
        row = spans.select(*keys, start, end).join(less, start).join(most, end).where(held[0] > 0).select(*keys, held[0].alias("n"), kinds.alias("kinds"))
        out = row if out is None else out.unionByName(row)
    return out if len(names) <= SIDE_BY_SIDE else out.groupBy(*keys).agg(F.max("n").alias("n"), F.sum("kinds").alias("kinds"))


def oldest(det: DataFrame, labels: DataFrame, *, max_n: int | None = None, min_pts: int = 2, n_sectors: int = angles.SECTORS, unit: tuple[str, ...] = TRIP) -> DataFrame:
    """Predictions (n_trips, cluster_id, ...) from each cluster's n oldest trips, for every n up to the most.

    `unit` is what makes a trip, in order of age: with a camera beside the start, two cameras on one drive are two trips.
    Counts by cluster, trip rank and sector are repeated for each larger n, not the detections. Clusters with fewer
    than `min_pts` detections left are not predicted.
    """
    d = labels.where("cluster_id is not null").select("id", "cluster_id").join(det.select("id", "sign_type", *unit, "x_mm", "y_mm", "dir"), "id")
    trip = d.groupBy("cluster_id", "sign_type", *unit, angles.sector("dir", n_sectors).cast("long").alias("sector")).agg(F.count("*").alias("k"), F.sum("x_mm").alias("sx"), F.sum("y_mm").alias("sy"))
    ranked = cut(trip.withColumn("r", F.dense_rank().over(Window.partitionBy("cluster_id").orderBy(*unit))))
    most = ranked.agg(F.max("r")).first()[0] or 0
    most = min(most, max_n or most)
    if not most:
        return ranked.select(F.lit(1).cast("long").alias("n_trips"), "cluster_id", "sign_type", F.col("sx").cast("double").alias("x_mm"), F.col("sy").cast("double").alias("y_mm"), F.lit(0.0).alias("dir"), F.col("k").alias("n_points")).limit(0)
    each = ranked.where(F.col("r") <= most).withColumn("n_trips", F.explode(F.sequence(F.col("r").cast("long"), F.lit(most).cast("long"))))
    parts = each.groupBy("n_trips", "cluster_id", "sign_type", "sector").agg(F.sum("k").alias("k"), F.sum("sx").alias("sx"), F.sum("sy").alias("sy"))
    whole = parts.groupBy("n_trips", "cluster_id", "sign_type").agg((F.sum("sx") / F.sum("k")).alias("x_mm"), (F.sum("sy") / F.sum("k")).alias("y_mm"), F.max_by("sector", F.struct(F.col("k"), -F.col("sector"))).alias("sector"), F.sum("k").alias("n_points"))
    return whole.where(F.col("n_points") >= min_pts).select("n_trips", "cluster_id", "sign_type", "x_mm", "y_mm", angles.sector_mid(F.col("sector"), n_sectors).cast("double").alias("dir"), "n_points")


def curve(det: DataFrame, labels: DataFrame, truth: DataFrame, *, max_n: int | None = None, approach: str | None = None, recluster: bool = False, unit: tuple[str, ...] = TRIP, **score) -> DataFrame:
    """(n_trips, scores). With `recluster` the sightings that are left are clustered anew, for every n at once."""
    return evaluate.score(_cut_down(det, labels, max_n=max_n, approach=approach, recluster=recluster, unit=unit), truth, keys=["n_trips"], **score)


def _cut_down(det: DataFrame, labels: DataFrame, *, max_n: int | None = None, approach: str | None = None, recluster: bool = False, unit: tuple[str, ...] = TRIP) -> DataFrame:
    """Predictions (n_trips, cluster_id, ...) from the n oldest trips of each cluster, for every n."""
    if not recluster:
        return oldest(det, labels, max_n=max_n, unit=unit)
    d = labels.where("cluster_id is not null").select("id", "cluster_id").join(det.select("id", *unit), "id")
    ranked = cut(d.withColumn("r", F.dense_rank().over(Window.partitionBy("cluster_id").orderBy(*unit))).select("id", "r"))
    most = min(ranked.agg(F.max("r")).first()[0] or 0, max_n or 1 << 30)
    return _again(det, ranked, approach, most)


def _again(det: DataFrame, ranked: DataFrame, approach: str, most: int) -> DataFrame:
    """Predictions (n_trips, cluster_id, ...) of a clustering of each n's sightings.

    The n are told apart by the type, which every approach keeps apart, and by the ids, whose order within an n stays.
    Ids too large to be told apart so are clustered in a job for each n.
    """
    runs = most + 1
    columns = ["id", "sign_type", "x_mm", "y_mm", "dir"]
    least, largest = det.agg(F.min("id"), F.max("id")).first()
    if max(abs(least or 0), abs(largest or 0)) < (1 << 62) // runs:
        n = F.explode(F.sequence(F.col("r").cast("long"), F.lit(most).cast("long"))).alias("n_trips")
        each = det.select(*columns).join(ranked.where(F.col("r") <= most), "id").select(*columns, n)
        each = cut(each.select(*[(F.col(c) * runs + F.col("n_trips")).alias(c) if c in ("id", "sign_type") else F.col(c) for c in columns]))
        pred = summarize.predict(cut(approaches.run(approach, each)), each)
        own = [F.expr(f"({c} - pmod({c}, {runs})) div {runs}").alias(c) for c in ("cluster_id", "sign_type")]
        return pred.select(F.pmod("sign_type", F.lit(runs)).cast("long").alias("n_trips"), *own, "x_mm", "y_mm", "dir", "n_points")
    out = None
    for k in range(1, runs):
        kept = cut(det.join(ranked.where(F.col("r") <= k), "id", "left_semi"))
        row = summarize.predict(cut(approaches.run(approach, kept)), kept).withColumn("n_trips", F.lit(k).cast("long"))
        out = row if out is None else out.unionByName(row)
    return out


def curves(det: DataFrame, truth: DataFrame, names: list[str] = approaches.NAMES, *, recluster: bool = False, unit: tuple[str, ...] = TRIP, max_dist: float = evaluate.MAX_DIST, most_rows: int = regions.REGION) -> DataFrame:
    """(approach, n_trips, scores) as by curve(), of the published parameters, for every number of trips.

    Regions lie apart, so each is clustered, cut down to its oldest trips and matched by itself, in one pass for all
    approaches and all n. Regions of more than `most_rows` rows, or with a row that has no direction, go through curve()'s
    operators, and the sums of both are added.
    """
    runs = [(name, {k: v for k, v in approaches.PUBLISHED[name].items() if k != "min_pts"}) for name in names if approaches.PUBLISHED[name]["min_pts"] == 2]
    if len(runs) < len(names):
        raise ValueError("in memory two sightings make a cluster")
    reach = max(p["eps"] for _, p in runs)
    found = regions.find(det, truth, reach=reach, max_dist=max_dist)
    sizes = cut(found.sizes.withColumn("small", (F.col("n") <= most_rows) & (F.col("blank") == 0)))
    n, n_small = sizes.agg(F.count("*"), F.sum(F.when(F.col("small"), F.col("n")))).first()
    total = truth.count()
    small = sizes.where("small").select("region")
    place = [F.col(c).cast("double").alias(c) for c in ("x_mm", "y_mm", "dir")]
    rows = found.rows.select("region", "sign_type", F.lit(False).alias("is_truth"), "id", *place, F.struct(*unit).alias("unit"))
    rows = rows.unionByName(found.truths.select("region", "sign_type", F.lit(True).alias("is_truth"), F.col("sign_id").alias("id"), *place), allowMissingColumns=True)
    tasks = max(2 * det.sparkSession.sparkContext.defaultParallelism, math.ceil((n_small or 0) / (2 * regions.ROWS)))
    rows = rows.join(small, "region", "left_semi").repartition(tasks, "region")
    rows = rows.withColumn("unit", F.dense_rank().over(Window.partitionBy("region").orderBy("unit")).cast("long"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for region in regions.chunks(batches):
            held = local.Regions([(i, xy, d, t, 0) for i, xy, d, t, _ in region], reach=reach)
            units = np.concatenate([u for *_, u in region])
            for name, told in held.curves(runs, units, max_dist, again=recluster):
                if told:
                    yield pa.RecordBatch.from_pylist([{"approach": name, "n_trips": k, **dict(zip(local.SUMS, now, strict=True)), **dict(zip(last_, last, strict=True))} for k, now, last in told], schema=schema)

    last_ = [f"last_{c}" for c in local.SUMS]
    types = [pa.int64(), pa.int64(), *[pa.float64()] * 4]
    schema = pa.schema([("approach", pa.string()), ("n_trips", pa.int64()), *zip(local.SUMS, types, strict=True), *zip(last_, types, strict=True)])
    ddl = "approach string, n_trips long, " + ", ".join(f"{c} {'long' if i < 2 else 'double'}" for cs in (local.SUMS, last_) for i, c in enumerate(cs))
    sums = cut(rows.select("region", "sign_type", "is_truth", "id", "x_mm", "y_mm", "dir", "unit").mapInArrow(run, ddl).groupBy("approach", "n_trips").agg(*[F.sum(c).alias(c) for c in (*local.SUMS, *last_)]))
    large = sizes.where("not small").select("region")
    if not large.isEmpty():
        d, t = (cut(x.join(large, "region", "left_semi").drop("region")) for x in (found.rows, found.truths))
        for name in names:
            sums = sums.unionByName(_sums(d, t, name, recluster, unit, max_dist))
        sums = sums.groupBy("approach", "n_trips").agg(*[F.sum(c).alias(c) for c in (*local.SUMS, *last_)])
    # what ended at a lesser n holds on; a row for each number of trips of an approach
    before = Window.partitionBy("approach").orderBy("n_trips").rowsBetween(Window.unboundedPreceding, -1)
    whole = sums.select("approach", "n_trips", *[(F.col(c) + F.coalesce(F.sum(f"last_{c}").over(before), F.lit(0))).alias(c) for c in local.SUMS]).where("found > 0")
    tp = F.col("hits")
    p, r = tp / F.col("found"), tp / F.nullif(F.lit(total), F.lit(0))
    mean = lambda c: F.col(c) / F.nullif(tp, F.lit(0))
    return whole.select("approach", "n_trips", tp.alias("tp"), (F.col("found") - tp).alias("fp"), (F.lit(total).cast("long") - tp).alias("fn"), p.alias("precision"), r.alias("recall"), (2 * p * r / F.nullif(p + r, F.lit(0.0))).alias("f1"), mean("ang").alias("mae_ang"), F.sqrt(mean("ang2")).alias("rmse_ang"), mean("loc").alias("mae_loc_m"), F.sqrt(mean("loc2")).alias("rmse_loc_m"))


def _sums(det: DataFrame, truth: DataFrame, name: str, recluster: bool, unit: tuple[str, ...], max_dist: float) -> DataFrame:
    """The sums of curves() over the given regions, through the DataFrame operators."""

    def make() -> DataFrame:
        pred = _cut_down(det, approaches.labels(name, det), approach=name, recluster=recluster, unit=unit)
        m = evaluate.match(pred, truth, max_dist, keys=["n_trips"])
        sums = [F.count("*").alias("found"), F.count("sign_id").alias("hits"), *[F.coalesce(F.sum(e), F.lit(0.0)).alias(c) for c, e in (("ang", F.col("d_ang")), ("ang2", F.col("d_ang") ** 2), ("loc", F.col("d_loc_m")), ("loc2", F.col("d_loc_m") ** 2))]]
        each = m.groupBy("n_trips").agg(*sums)
        last = F.col("n_trips") == F.max("n_trips").over(Window.partitionBy(F.lit(0)))  # over a row for each number of trips
        return each.select(F.lit(name).alias("approach"), "n_trips", *local.SUMS, *[F.when(last, F.col(c)).otherwise(F.lit(0)).alias(f"last_{c}") for c in local.SUMS])

    return settle(det.sparkSession, make)


def knee(scores: DataFrame, tolerance: float = 0.01, *, keys: list[str] | None = None) -> DataFrame:
    """The least number of trips whose F1 is within `tolerance` of the best. A row for each number of trips comes in.

    With `keys` (say, the approach) one for each of their values.
    """
    best = scores.groupBy(*(keys or [])).agg(F.max("f1").alias("best"))
    met = scores.join(F.broadcast(best), keys) if keys else scores.crossJoin(F.broadcast(best))
    return met.where(F.col("f1") >= F.col("best") - tolerance).groupBy(*(keys or [])).agg(F.min("n_trips").alias("n_trips"))
