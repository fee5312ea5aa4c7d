"""Queries over the given tables: the fixtures, each method, variant, baseline, measure and experiment."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dirloc.functions import angles, geo
from dirloc.operators import approaches, density, evaluate, grid, prep, scenarios, split, summarize, trips, tune
from dirloc.plans.lineage import cut, settle
from dirloc.sources import fixtures
from dirloc.sources.tables import table
from dirloc.streaming import live

#: Metres in which both heights of a detected object are taken, so that 2400 pixels are a metre at a metre's distance.
OBJECT_M = 0.83
PIXELS_PER_METRE = 2400.0
CONFIDENCES = list(range(60, 101, 4))
DISTANCES = [5, 10, 15, 20, 25, 30, 35, 40, 45, 50]
PERCENTS = [5, 10, 25, 50, 75, 90, 95, 99, 100]
COMMON_EPS = 10.7
#: Where the plane's origin is taken to be.
LAT0, LON0 = 57.0, 10.0
SECTOR_NUMBERS = [8, 12, 18, 36, 72]
OUTLIER_DEGREES = 30.0
DETECTION = ["id", "sign_type", "planted_sign", "conf_pct", "dist_m", "x_mm", "y_mm", "dir"]


def r6(*columns: str) -> list[Column]:
    return [F.round(F.col(c), 6).alias(c) for c in columns]


def det(spark: SparkSession, sf: str, layout: str = "calm") -> DataFrame:
    """Cleaned detections, computed once for the steps that follow."""
    return settle(spark, lambda: fixtures.detections(spark, sf, layout))


def fix_truths(spark, sf, layout="calm"):
    return fixtures.truths(spark, sf, layout)


def fix_detections(spark, sf, layout="calm"):
    return fixtures.detections(spark, sf, layout).select(*DETECTION)


def funnel(spark, sf):
    raw = fixtures.detections_raw(spark, sf)
    return prep.funnel(raw, fixtures.corrections(raw))


def confidence_sweep(spark, sf):
    return prep.sweep(fixtures.detections_raw(spark, sf), "conf_pct", CONFIDENCES, "least")


def distance_sweep(spark, sf):
    return prep.sweep(fixtures.detections_raw(spark, sf), "dist_m", DISTANCES, "most")


def corrections_applied(spark, sf):
    raw = fixtures.detections_raw(spark, sf)
    return prep.apply_corrections(raw, fixtures.corrections(raw)).groupBy("sign_type").agg(F.count("*").alias("n"), F.min("id").alias("first_id"), F.max("id").alias("last_id"))


def headings(spark, sf):
    h = geo.heading(fixtures.image_fixes(spark, sf))
    return h.select("image_id", "trip_id", *r6("heading"), F.round(angles.opposite("heading"), 6).alias("facing"))


def lens_positions(spark, sf):
    h = geo.heading(fixtures.image_fixes(spark, sf)).withColumn("dist", geo.lens_distance(F.col("f35_mm"), F.col("img_w"), F.col("box_h_px"), OBJECT_M))
    x, y = geo.offset(F.col("cam_x_mm"), F.col("cam_y_mm"), F.col("heading"), F.col("dist"))
    return h.select("image_id", F.round("dist", 6).alias("dist_m"), (F.col("dist") <= 30).alias("near"), x.alias("x_mm"), y.alias("y_mm"))


def asof_fix(spark, sf):
    """Every image with its trip's latest fix before it."""
    f = fixtures.image_fixes(spark, sf)
    return geo.asof_fix(f.select("image_id", "trip_id", "ts"), f, earlier=True).select("image_id", "trip_id", "fix_cam_x_mm", "fix_cam_y_mm")


def pixel_error_curve(spark, sf):
    px = F.explode(F.sequence(F.lit(1), F.lit(5))).alias("error_px")
    d = table(spark, sf, "lineitem").select(F.col("l_quantity").cast("long").alias("dist_m")).distinct().select("dist_m", px)
    return d.select("dist_m", F.col("error_px").cast("long").alias("error_px"), F.round(geo.pixel_error(F.col("dist_m"), F.col("error_px"), PIXELS_PER_METRE), 6).alias("off_m"))


def circ_gap_pairs(spark, sf):
    """Each sighting's direction and that of the sign it is of: their gaps, round and straight, its sector and its opposite."""
    d = fixtures.detections(spark, sf).select("id", F.col("dir").alias("a"), "planted_sign")
    t = fixtures.truths(spark, sf).select(F.col("sign_id").alias("planted_sign"), F.col("dir").alias("b"))
    return d.join(t, "planted_sign").select("id", "a", "b", angles.circ_gap("a", "b").cast("long").alias("circ"), angles.lin_gap("a", "b").cast("long").alias("lin"), angles.sector(F.col("a")).cast("long").alias("sector_a"), angles.opposite("a").cast("long").alias("opposite_a"))


def chord_table(spark, sf):
    """The chord of the angle between each sighting's direction and north, and the scale that balances it with 11 metres."""
    a = F.col("a").cast("double")
    d = fixtures.detections(spark, sf).withColumn("north", F.lit(0).cast("long"))
    return d.select("id", angles.circ_gap("dir", "north").cast("long").alias("a")).where("a > 0").select("id", "a", F.round(angles.chord_of(a), 6).alias("chord"), F.round(11.0 / angles.chord_of(a), 6).alias("balance"))


def unit_points(spark, sf):
    """Sightings' directions as points of the unit circle; the straight distance of each to that of 0 degrees."""
    x, y = angles.unit(F.col("a"))
    return fixtures.detections(spark, sf).select("id", F.col("dir").alias("a")).select("id", "a", x.alias("x"), y.alias("y")).select("id", "a", *r6("x", "y"), F.round(F.sqrt((F.col("x") - 1) * (F.col("x") - 1) + F.col("y") * F.col("y")), 6).alias("chord"))


def projected(spark, sf):
    """Signs' places as latitude and longitude, projected back, and their great-circle distance from the plane's origin."""
    t = fixtures.truths(spark, sf)
    lat, lon = geo.to_latlon(F.col("x_mm"), F.col("y_mm"), LAT0, LON0)
    t = t.select("sign_id", lat.alias("lat"), lon.alias("lon"))
    x, y = geo.to_plane(F.col("lat"), F.col("lon"), LAT0, LON0)
    far = geo.haversine(F.lit(LAT0), F.lit(LON0), F.col("lat"), F.col("lon"))
    return t.select("sign_id", *r6("lat", "lon"), x.alias("x_mm"), y.alias("y_mm"), F.round(far, 3).alias("far_m"))


def centre_errors(spark, sf):
    """Centres of the circular approach's clusters with their standard errors."""
    d = det(spark, sf)
    met = d.join(approaches.run("place_then_circular", d).where("cluster_id is not null").select("id", "cluster_id"), "id")
    return summarize.centre(met, ["cluster_id"], stderr=True).select("cluster_id", *r6("x_mm", "y_mm", "x_mm_stderr", "y_mm_stderr"))


def wind_rose_junction(spark, sf):
    d = fixtures.detections(spark, sf).join(fixtures.truths(spark, sf).where("kind in (0, 1)").select(F.col("sign_id").alias("planted_sign"), "kind"), "planted_sign")
    return summarize.wind_rose(d, ["kind"])


def eps_pairs(spark, sf):
    p = grid.pairs(fixtures.detections(spark, sf), keys=["sign_type"], coords=["x_mm", "y_mm"], eps=3900.0)
    return p.select("a", "b", F.col("d2").cast("long").alias("d2"))


def cluster(spark, sf, name, layout="calm", **params):
    return approaches.run(name, det(spark, sf, layout), **params)


def angle_first(spark, sf, layout="calm"):
    return approaches.two_step(det(spark, sf, layout), 10.7, 2, 27.5, "circular", "angle_first")


def fuzzy_c_sweep(spark, sf):
    """Scores of the fuzzy approach for one to four centres."""
    d, t = det(spark, sf), cut(fixtures.truths(spark, sf))
    out = None
    for c in (1, 2, 3, 4):
        row = _scores(evaluate.score(summarize.predict(cut(approaches.run("place_then_fuzzy", d, c=c)), d), t)).withColumn("c", F.lit(c).cast("long"))
        out = row if out is None else out.unionByName(row)
    return out


def predict(spark, sf, name, layout="calm", **how):
    d = det(spark, sf, layout)
    return summarize.predict(cut(approaches.run(name, d)), d, **how).select("cluster_id", "sign_type", *r6("x_mm", "y_mm", "dir"), "n_points")


def sector_sweep(spark, sf):
    """Scores of the circular approach by the number of sectors that directions are counted in."""
    d, t = det(spark, sf), cut(fixtures.truths(spark, sf))
    labels = cut(approaches.run("place_then_circular", d))
    pred = None
    for n in SECTOR_NUMBERS:
        row = summarize.predict(labels, d, n_sectors=n).withColumn("n_sectors", F.lit(n).cast("long"))
        pred = row if pred is None else pred.unionByName(row)
    return _scores(evaluate.score(pred, t, keys=["n_sectors"]))


def direction_estimators(spark, sf):
    """Scores of the circular approach by how a cluster's direction is taken."""
    d, t = det(spark, sf), cut(fixtures.truths(spark, sf))
    labels = cut(approaches.run("place_then_circular", d))
    out = None
    for how in ("sector", "circmean", "mode"):
        row = _scores(evaluate.score(summarize.predict(labels, d, direction=how), t)).withColumn("direction", F.lit(how))
        out = row if out is None else out.unionByName(row)
    return out


def truth_candidates(spark, sf):
    d = det(spark, sf)
    c = evaluate.candidates(summarize.predict(cut(approaches.run("place_then_circular", d)), d), fixtures.truths(spark, sf))
    return c.select("cluster_id", "sign_type", "sign_id", *r6("d_ang", "d_loc_m", "score"))


def match(spark, sf, order="cluster_id", layout="calm", name="place_then_circular"):
    d = det(spark, sf, layout)
    m = evaluate.match(summarize.predict(cut(approaches.run(name, d)), d), fixtures.truths(spark, sf, layout), order=order)
    return m.select("cluster_id", "sign_type", "sign_id", *r6("d_ang", "d_loc_m", "score"))


def _scores(df: DataFrame) -> DataFrame:
    real = {"precision", "recall", "f1", "mae_ang", "rmse_ang", "mae_loc_m", "rmse_loc_m"}
    return df.select(*[F.round(c, 6).alias(c) if c in real else F.col(c) for c in df.columns])


def scores_all(spark, sf, layout="calm", **how):
    return _scores(approaches.compare(det(spark, sf, layout), cut(fixtures.truths(spark, sf, layout)), **how))


def leaderboard(spark, sf):
    b = evaluate.leaderboard(scores_all(spark, sf))
    return b.select("approach", "f1", F.col("rank").cast("long").alias("rank"))


def costs(spark, sf):
    return approaches.costs(det(spark, sf))


def scores_by_type(spark, sf):
    d = det(spark, sf)
    return _scores(evaluate.score(summarize.predict(cut(approaches.run("place_then_circular", d)), d), cut(fixtures.truths(spark, sf)), by="sign_type"))


def _matches(spark, sf, layout="calm") -> DataFrame:
    """The matched predictions of all approaches, with `approach`; all are clustered in one pass and matched at once."""
    pred = approaches.predictions(dict.fromkeys(approaches.NAMES, {}), det(spark, sf, layout))
    return settle(spark, lambda: evaluate.match(pred, cut(fixtures.truths(spark, sf, layout)), keys=["approach"]))


def angle_error_percentiles(spark, sf):
    return evaluate.angle_percentiles(_matches(spark, sf), PERCENTS, keys=["approach"]).select("approach", "percent", *r6("d_ang"))


def angle_outliers(spark, sf):
    o = evaluate.outliers(_matches(spark, sf), over=OUTLIER_DEGREES, keys=["approach"])
    return o.select("approach", "matched", "outliers", *r6("share", "mae_ang", "median"))


def splits(spark, sf):
    return cut(split.by_separation(fixtures.detections(spark, sf), fixtures.truths(spark, sf)))


def split_report(spark, sf):
    return split.report(splits(spark, sf))


def split_table(spark, sf):
    return split.table(splits(spark, sf))


def split_violations(spark, sf):
    return split.violations(splits(spark, sf), det(spark, sf), fixtures.truths(spark, sf))


def split_violations_by_id(spark, sf):
    """What the checker finds where rows are dealt to parts by their ids alone."""
    s = splits(spark, sf)
    by_id = s.withColumn("split", F.get(F.array(*map(F.lit, split.SPLITS)), (F.col("id") % 3).cast("int")))
    return split.violations(by_id, det(spark, sf), fixtures.truths(spark, sf))


def trip_summary(spark, sf):
    """Trips of each cluster: how many, and what its oldest two hold."""
    d = det(spark, sf)
    labels = cut(approaches.run("place_then_circular", d))
    n = trips.oldest(d, labels, max_n=2).where("n_trips = 2")
    most = labels.where("cluster_id is not null").join(d.select("id", "trip_start"), "id").groupBy("cluster_id").agg(F.countDistinct("trip_start").alias("trips"))
    return n.join(most, "cluster_id").select("cluster_id", "sign_type", "trips", *r6("x_mm", "y_mm", "dir"), "n_points")


def trip_curve(spark, sf, recluster=False, cameras=False):
    """Scores of each approach from the n oldest trips of its clusters, for every n up to the most.

    With `cameras`, two cameras (told by the ids) on one drive are two trips.
    """
    d, t = det(spark, sf), cut(fixtures.truths(spark, sf))
    d = d.withColumn("camera", F.col("id") % 2) if cameras else d
    unit = (*trips.TRIP, "camera") if cameras else trips.TRIP
    return settle(spark, lambda: _scores(trips.curves(d, t, recluster=recluster, unit=unit)))


def trip_knee(spark, sf):
    return trips.knee(cut(trip_curve(spark, sf)), keys=["approach"])


def scenario(spark, sf, kind):
    """The five approaches at one kind of junction: their clusters, and what of the signs there they find, add and miss."""
    d, t = scenarios.pick(det(spark, sf), fixtures.truths(spark, sf), kind)
    d, t = cut(d), cut(t)
    out = None
    for name in approaches.NAMES:
        labels = cut(approaches.run(name, d))
        row = labels.agg(F.countDistinct("cluster_id").alias("clusters"), F.count("cluster_id").alias("clustered"), F.count("*").alias("detections")).withColumn("approach", F.lit(name))
        row = row.join(evaluate.score(summarize.predict(labels, d), t).select(F.col("tp").alias("found"), F.col("fp").alias("extra"), F.col("fn").alias("missed"), *r6("mae_ang", "mae_loc_m")))  # two single rows
        out = row if out is None else out.unionByName(row)
    return out.select("approach", "clusters", "clustered", "detections", "found", "extra", "missed", "mae_ang", "mae_loc_m")


def centres_at_junction(spark, sf):
    """The five approaches' predictions, one below the other, by the junction that a cluster's first sighting is of."""
    d = det(spark, sf)
    out = approaches.predictions(dict.fromkeys(approaches.NAMES, {}), d)
    of = d.select(F.col("id").alias("cluster_id"), F.expr("planted_sign div 48").alias("junction"))
    return out.join(of, "cluster_id").select("approach", "junction", "cluster_id", "sign_type", *r6("x_mm", "y_mm", "dir"), "n_points")


def approaches_differ(spark, sf):
    """Sightings that two approaches put in clusters of the same name, and that only one does."""
    d = det(spark, sf)
    a, b = (cut(approaches.run(n, d).where("cluster_id is not null").select("id", "cluster_id")) for n in ("place_then_circular", "joint_chord"))
    parts = {"both": a.intersect(b), "only_place_then_circular": a.exceptAll(b), "only_joint_chord": b.exceptAll(a)}
    out = None
    for name, rows in parts.items():
        row = rows.agg(F.count("*").alias("n")).select(F.lit(name).alias("which"), "n")
        out = row if out is None else out.unionByName(row)
    return out


def top_signs(spark, sf):
    """The ten clusters that were seen most often; ties to the lower name."""
    d = det(spark, sf)
    p = summarize.predict(cut(approaches.run("place_then_circular", d)), d)
    return p.orderBy(F.desc("n_points"), "cluster_id").limit(10).select("cluster_id", "sign_type", *r6("x_mm", "y_mm", "dir"), "n_points")


def embed_density(spark, sf):
    return density.dbscan(fixtures.embedding_points(spark, sf), ["x", "y"], 0.025, 2).select("id", "sign_type", "cluster_id")


def agreement(spark, sf):
    d = det(spark, sf)
    planted = d.select("id", "planted_sign")
    out = None
    for name in approaches.NAMES:
        row = evaluate.agreement(cut(approaches.run(name, d)), planted, right="planted_sign").withColumn("approach", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out.select("approach", "n", *r6("rand", "adjusted_rand"))


def tuned(spark, sf, patience=1000):
    """The search of each approach on the training part until `patience` trials bring no gain in validation.

    The best trial by validation is scored on the test part, too.
    """
    d, t, s = det(spark, sf), cut(fixtures.truths(spark, sf)), splits(spark, sf)
    packed, rows = tune.pack(d, t, s), []
    for name in approaches.NAMES:
        for h in tune.search(packed, name, patience=patience):
            rows.append((name, h["trial"], {k: float(v) for k, v in h["params"].items()}, h["train_f1"], h["validation_f1"], h["best"], tune.report(packed, name, h["params"]) if h["best"] else None))
    return spark.createDataFrame(rows, "approach string, trial long, params map<string, double>, train_f1 double, validation_f1 double, best boolean, test_f1 double")


def tuned_scores(spark, sf, patience=100):
    """The five approaches with the parameters that a search finds, scored on the test part by the DataFrame operators."""
    d, t, s = det(spark, sf), cut(fixtures.truths(spark, sf)), splits(spark, sf)
    packed = tune.pack(d, t, s)
    test, truths = tune.part(d, t, s, "test")
    test, truths = cut(test), cut(truths)
    best = {name: next(h["params"] for h in found if h["best"]) for name, found in tune.searches(packed, approaches.NAMES, patience=patience).items()}
    best = {name: best[name] for name in approaches.NAMES}
    return _scores(evaluate.score(approaches.predictions(best, test), truths, keys=["approach"], runs=approaches.named(spark, approaches.NAMES)))


def scores_test(spark, sf):
    """The five approaches with their published parameters on the test part."""
    test, truths = tune.part(det(spark, sf), fixtures.truths(spark, sf), splits(spark, sf), "test")
    return _scores(approaches.compare(cut(test), cut(truths)))


def plain_trials(how: str) -> list[tuple[str, dict]]:
    """Trials of all approaches without a search: random ones, or a grid."""
    return [(name, p) for name in approaches.NAMES for p in (tune.random(tune.space(name), 32) if how == "random" else tune.grid(tune.space(name), {1: 32, 2: 6}.get(len(tune.space(name)), 2)))]


def tuned_plain(spark, sf, how="random"):
    """Random or grid trials of each approach on the training, validation and test parts."""
    packed, out = tune.pack(det(spark, sf), cut(fixtures.truths(spark, sf)), splits(spark, sf)), None
    for name in approaches.NAMES:
        row = tune.evaluate_batch(packed, name, [p for n, p in plain_trials(how) if n == name]).withColumn("approach", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return _scores(out.select("approach", *[c for c in out.columns if c != "approach"]))


def trip_sessions(spark, sf):
    s = live.trip_sessions(table(spark, sf, "events"), "6 hours")
    return s.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def events_per_type_window(spark, sf, slide=None):
    s = live.type_counts(table(spark, sf, "events"), "1 day", slide)
    return s.select("event_type", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def trips_by_gap(spark, sf):
    """Trips by the pause between fixes, as a window over each camera's fixes."""
    t = trips.assign(fixtures.image_fixes(spark, sf), 6 * 3600)
    return t.groupBy("trip_id").agg(F.max("trip").alias("trips"), F.count("*").alias("fixes"))


def images_during_trips(spark, sf):
    """How many images of all cameras fall into each trip's time, by their types' number."""
    f = fixtures.image_fixes(spark, sf)
    spans = trips.intervals(f.select("trip_id", "ts"), 6 * 3600)
    return trips.tally(f.select("ts", F.col("sign_type").alias("kind")), spans, keys=["trip_id", "trip"], kind="kind")


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Predictions of the wrap-aware two-step approach, matched to truth."""
    return match(spark, sf)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "fix_truths": fix_truths,
    "fix_truths_rough": partial(fix_truths, layout="rough"),
    "fix_detections": fix_detections,
    "fix_detections_rough": partial(fix_detections, layout="rough"),
    "funnel": funnel,
    "confidence_sweep": confidence_sweep,
    "distance_sweep": distance_sweep,
    "corrections_applied": corrections_applied,
    "headings": headings,
    "lens_positions": lens_positions,
    "asof_fix": asof_fix,
    "pixel_error_curve": pixel_error_curve,
    "circ_gap_pairs": circ_gap_pairs,
    "chord_table": chord_table,
    "unit_points": unit_points,
    "projected": projected,
    "centre_errors": centre_errors,
    "wind_rose_junction": wind_rose_junction,
    "eps_pairs": eps_pairs,
    **{n: partial(cluster, name=n) for n in approaches.NAMES},
    **{f"{n}_rough": partial(cluster, name=n, layout="rough") for n in ("place_then_linear", "place_then_circular", "joint_chord")},
    "place_only_minpts4": partial(cluster, name="place_only", min_pts=4),
    "joint_chord_minpts4": partial(cluster, name="joint_chord", min_pts=4),
    "joint_chord_unscaled": partial(cluster, name="joint_chord", scale=1.0),
    "angle_first": angle_first,
    "angle_first_rough": partial(angle_first, layout="rough"),
    "fuzzy_c_sweep": fuzzy_c_sweep,
    **{f"predict_{n}": partial(predict, name=n) for n in approaches.NAMES},
    "sector_sweep": sector_sweep,
    "direction_estimators": direction_estimators,
    "truth_candidates": truth_candidates,
    "match_circular": match,
    "match_by_size": partial(match, order="size"),
    "match_best_first": partial(match, order="best"),
    "scores_all": scores_all,
    "scores_all_rough": partial(scores_all, layout="rough"),
    "scores_common_eps": partial(scores_all, eps=COMMON_EPS),
    "scores_detectable": partial(scores_all, truth_scope="detectable"),
    "scores_test": scores_test,
    "leaderboard": leaderboard,
    "costs": costs,
    "scores_by_type": scores_by_type,
    "angle_error_percentiles": angle_error_percentiles,
    "angle_outliers": angle_outliers,
    "split_report": split_report,
    "split_table": split_table,
    "split_violations": split_violations,
    "split_violations_by_id": split_violations_by_id,
    "trip_summary": trip_summary,
    "trip_curve": trip_curve,
    "trip_curve_cameras": partial(trip_curve, cameras=True),
    "trip_curve_recluster": partial(trip_curve, recluster=True),
    "trip_knee": trip_knee,
    **{f"scenario_{k}": partial(scenario, kind=k) for k in fixtures.KINDS},
    "centres_at_junction": centres_at_junction,
    "embed_density": embed_density,
    "agreement": agreement,
    "approaches_differ": approaches_differ,
    "top_signs": top_signs,
    "tuned_tpe": tuned,
    "tuned_scores": tuned_scores,
    "tuned_random": tuned_plain,
    "tuned_grid": partial(tuned_plain, how="grid"),
    "trip_sessions": trip_sessions,
    "events_per_type_window": events_per_type_window,
    "events_per_type_sliding": partial(events_per_type_window, slide="6 hours"),
    "trips_by_gap": trips_by_gap,
    "images_during_trips": images_during_trips,
}
