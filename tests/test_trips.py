"""Trip curves: every number of trips, every approach."""

import datetime

import numpy as np
import pytest
from pyspark.sql import functions as F

from dirloc import queries
from dirloc.operators import approaches, evaluate, local, regions, summarize, trips
from dirloc.plans.lineage import cut
from dirloc.sources import fixtures


def most_trips(det, labels):
    d = labels.where("cluster_id is not null").join(det.select("id", "trip_start"), "id")
    return d.groupBy("cluster_id").agg(F.countDistinct("trip_start").alias("n")).agg(F.max("n")).first()[0]


def test_curve_is_whole(spark, sf):
    det = queries.det(spark, sf)
    got = queries.trip_curve(spark, sf).collect()
    by = {a: sorted(r.n_trips for r in got if r.approach == a) for a in approaches.NAMES}
    assert by == {a: list(range(1, most_trips(det, approaches.run(a, det)) + 1)) for a in approaches.NAMES}


def test_knee_of_each_approach(spark):
    rows = [("a", 1, 0.5), ("a", 2, 0.9), ("a", 12, 0.905), ("b", 1, 0.5), ("b", 2, 0.6), ("b", 12, 0.9)]
    got = trips.knee(spark.createDataFrame(rows, "approach string, n_trips long, f1 double"), keys=["approach"]).collect()
    assert {r.approach: r.n_trips for r in got} == {"a": 2, "b": 12}


@pytest.mark.parametrize("name", ["joint_chord"])
def test_clustered_anew_at_once_as_one_by_one(spark, sf, name):
    det, truth = queries.det(spark, sf, "rough"), cut(fixtures.truths(spark, sf, "rough"))
    labels = cut(approaches.run(name, det))
    got = {r.n_trips: r for r in trips.curve(det, labels, truth, approach=name, recluster=True).collect()}
    assert sorted(got) == list(range(1, most_trips(det, labels) + 1))
    rank = {(r.cluster_id, r.trip_start): r.r for r in labels.join(det.select("id", "trip_start"), "id").selectExpr("cluster_id", "trip_start", "dense_rank() over (partition by cluster_id order by trip_start) r").where("cluster_id is not null").collect()}
    of = {r.id: r.cluster_id for r in labels.collect()}
    at = {r.id: r.trip_start for r in det.collect()}
    for n in (2, 5):
        ids = [i for i, c in of.items() if c is not None and rank[c, at[i]] <= n]
        kept = cut(det.where(F.col("id").isin(ids)))
        want = evaluate.score(summarize.predict(cut(approaches.run(name, kept)), kept), truth).first()
        assert (got[n].tp, got[n].fp, got[n].fn) == (want.tp, want.fp, want.fn)


def test_tally_lists_no_pairs(spark, monkeypatch):
    at = lambda s: None if s is None else datetime.datetime(2024, 1, 1) + datetime.timedelta(seconds=s)
    points = [(at(s), k) for s, k in [(0, "a"), (0, "a"), (10, "b"), (10, None), (3600, "c"), (7200, "a"), (None, "a"), (90000, "d")]]
    spans = [("x", 1, at(0), at(10)), ("x", 2, at(1), at(9)), ("y", 1, at(10), at(10)), ("y", 2, at(0), at(100000)), ("z", 1, at(5), at(3600)), ("z", 2, None, at(5))]
    p, s = spark.createDataFrame(points, "ts timestamp, kind string"), spark.createDataFrame(spans, 'trip_id string, trip long, start timestamp, `end` timestamp')
    want = {(r.trip_id, r.trip): (r.n, r.kinds) for r in trips.within(p, s).groupBy("trip_id", "trip").agg(F.count("*").alias("n"), F.countDistinct("kind").alias("kinds")).collect()}
    assert len(want) == 4
    for most in (64, 2):
        monkeypatch.setattr(trips, "SIDE_BY_SIDE", most)
        assert {(r.trip_id, r.trip): (r.n, r.kinds) for r in trips.tally(p, s, keys=["trip_id", "trip"], kind="kind").collect()} == want
    # 3,000 points in each of 3,000 spans
    many = spark.range(3000).select(F.timestamp_seconds("id").alias("ts"), F.lit("a").alias("kind"))
    wide = spark.range(3000).select(F.col("id").alias("trip"), F.timestamp_seconds(F.lit(0)).alias("start"), F.timestamp_seconds(F.lit(3000)).alias("end"))
    assert trips.tally(many, wide, keys=["trip"], kind="kind").where("n = 3000 and kinds = 1").count() == 3000


@pytest.mark.parametrize("recluster", [False, True])
def test_curves_of_regions_are_those_of_the_operators(spark, sf, monkeypatch, recluster):
    """Region by region in chunks, all regions through the operators for those that are large, and curve() over all."""
    monkeypatch.setattr(regions, "ROWS", 300)
    det, truth = queries.det(spark, sf, "rough"), cut(fixtures.truths(spark, sf, "rough"))
    names = ["place_then_circular", "place_then_fuzzy"][recluster:]
    want = {(a, r.n_trips): r for a in names for r in trips.curve(det, approaches.labels(a, det), truth, approach=a, recluster=recluster).collect()}
    for most_rows in (4000, 30):
        got = {(r.approach, r.n_trips): r for r in trips.curves(det, truth, names, recluster=recluster, most_rows=most_rows).collect()}
        assert set(got) == set(want)
        for k, r in got.items():
            assert (r.tp, r.fp, r.fn) == (want[k].tp, want[k].fp, want[k].fn)
            assert all(r[c] == pytest.approx(want[k][c], nan_ok=True) for c in ("f1", "mae_ang", "rmse_ang", "mae_loc_m", "rmse_loc_m"))


def test_a_truth_amid_a_ring_of_sightings(spark):
    """Its cells are beside none of the ring's, but the ring's middle is at it."""
    import math

    ring = [(i, 1, 10_000_000 + round(200_000 * math.cos(i / 20)), 10_000_000 + round(200_000 * math.sin(i / 20)), 90, i) for i in range(126)]
    det = spark.createDataFrame(ring, "id long, sign_type long, x_mm long, y_mm long, dir long, trip_start long")
    truth = spark.createDataFrame([(7, 1, 10_000_000, 10_000_000, 90), (8, 2, 10_000_000, 10_000_000, 90)], "sign_id long, sign_type long, x_mm long, y_mm long, dir long")
    got = trips.curves(det, truth, ["place_then_circular"]).where("n_trips = 126").first()
    assert (got.tp, got.fp, got.fn) == (1, 0, 1)


def test_curves_of_two_cameras(spark):
    """Four sightings of one sign on one drive by two cameras are two trips; the second moves the prediction."""
    rows = [(i, 1, 10_000_000 + 1000 * (i % 2), 10_000_000, 90, 0, i % 2) for i in range(4)]
    det = spark.createDataFrame(rows, "id long, sign_type long, x_mm long, y_mm long, dir long, trip_start long, camera long")
    truth = spark.createDataFrame([(7, 1, 10_000_000, 10_000_000, 90)], "sign_id long, sign_type long, x_mm long, y_mm long, dir long")
    for unit, want in (((*trips.TRIP, "camera"), {1: 0.0, 2: 0.5}), (trips.TRIP, {1: 0.5})):
        got = trips.curves(det, truth, unit=unit).collect()
        assert len(got) == len(approaches.NAMES) * len(want)
        assert all(r.tp == 1 and r.mae_loc_m == want[r.n_trips] for r in got)


def test_clustered_anew_in_one_pass(spark):
    """With the first trip alone the sightings between two groups are gone, and clustered anew they fall apart."""
    places = [(0, 0), (1, 0), (9, 1), (18, 0), (19, 0)]
    det = spark.createDataFrame([(i, 1, 10_000_000 + 1000 * x, 10_000_000, 90, t) for i, (x, t) in enumerate(places)], "id long, sign_type long, x_mm long, y_mm long, dir long, trip_start long")
    truth = spark.createDataFrame([(7, 1, 10_000_000, 10_000_000, 90)], "sign_id long, sign_type long, x_mm long, y_mm long, dir long")
    for recluster, want in ((False, {1: 1, 2: 1}), (True, {1: 2, 2: 1})):
        got = trips.curves(det, truth, ["place_then_circular"], recluster=recluster).collect()
        assert {r.n_trips: r.tp + r.fp for r in got} == want


def test_regions_in_memory_are_those_of_the_operator(spark):
    """Steps of just the gap and just over it, a row without a place, and regions that are too large for memory."""
    from dirloc.operators import density

    places = [0, 50_000, 100_000, 150_001, 200_001, 900_000, None]
    rows = spark.createDataFrame([(i - 9, k, x, None if x is None else 7) for k in (1, 2) for i, x in enumerate(places, 10 * k)], "id long, sign_type long, x_mm long, y_mm long")
    want = {(r.id, r.cluster_id) for r in density.dbscan(rows, ["x_mm", "y_mm"], 50_000, 1).collect() if r.cluster_id is not None}
    for most_rows, n in ((100, 12), (2, 2)):
        told, rest = regions.apart(rows, 50.0, most_rows=most_rows)
        got = [(r.id, r.component) for r in told.collect()]
        assert len(got) == n and set(got) <= want and rest.count() == 14 - n


@pytest.mark.parametrize("name", ["place_only", "place_then_circular", "joint_chord"])
def test_a_curve_adds_each_sighting_once(monkeypatch, name):
    """For no n are the rows or pairs of a region gone over anew; every n is as if made from its rows alone."""
    rng = np.random.default_rng(4)
    ids, held, units = rng.permutation(800), [], []
    for k in range(8):
        n = 10 * k + 3
        xy, truth = rng.integers(0, 30_000, (n, 2)).astype(float), rng.integers(0, 30_000, (3, 2))
        held.append((ids[100 * k : 100 * k + n], xy, rng.integers(0, 360, n).astype(float), np.column_stack([np.arange(3) + 3 * k, truth, [0, 120, 240]]).astype(float), 0))
        units.append(rng.integers(0, 2 * k + 1, n))
    params = {c: v for c, v in approaches.PUBLISHED[name].items() if c != "min_pts"}
    r, unit = local.Regions(held, reach=15.0), np.concatenate(units)
    label = r.cluster(name, **params)
    rank = np.zeros(len(label), int)
    for c in np.unique(label[label >= 0]):
        rank[label == c] = np.unique(unit[label == c], return_inverse=True)[1] + 1
    most = np.array([rank[r.of == k].max() for k in range(8)])
    assert len(set(most.tolist())) > 3
    want = []
    for n in range(1, most.max() + 1):
        found = []
        for c in np.unique(label[label >= 0]):
            at = (label == c) & (rank <= n)
            if at.sum() >= 2 and most[r.of[at][0]] >= n:
                found.append((r.ids[label == c].min(), r.of[at][0], *r.xy[at].mean(0), np.bincount((((r.dir[at] + 5) % 360) // 10).astype(int)).argmax() * 10.0))
        found = [np.array(f) for f in zip(*found)] if found else [np.zeros(0, int)] * 5
        hit, angle, m = r.matches(*found, 15.0)
        last = most[found[1]] == n
        want.append((n, len(last), len(hit), angle.sum(), m.sum(), last.sum(), last[hit].sum()))

    def never(*args, **kwargs):
        raise AssertionError("rows gone over anew")

    monkeypatch.setattr(local.Regions, "keep", never)
    monkeypatch.setattr(local.Regions, "predictions", never)
    got = r.curve(name, unit, 15.0, **params)
    assert [(n, now[0], now[1], last[0], last[1]) for n, now, last in got] == [(w[0], w[1], w[2], w[5], w[6]) for w in want]
    assert [(now[2], now[4]) for _, now, _ in got] == [pytest.approx(w[3:5]) for w in want]


def test_runs_of_the_same_clusters_are_gone_over_once(monkeypatch):
    """Each run's curve is as by itself; only rows of regions that the runs cluster otherwise are gone over again."""
    rng = np.random.default_rng(5)
    held = []
    for k in range(6):  # in every other region all sightings are at one spot and face one way
        n, wide = 9 + 5 * k, 40_000 if k % 2 else 1_000
        held.append((np.arange(n) + 100 * k, rng.integers(0, wide, (n, 2)).astype(float), rng.integers(0, 360 if k % 2 else 5, n).astype(float), np.array([[2 * k, 0.0, 0.0, 0.0], [2 * k + 1, 900.0, 900.0, 90.0]]), 0))
    runs = [(name, {c: v for c, v in approaches.PUBLISHED[name].items() if c != "min_pts"}) for name in ("place_only", "place_then_linear", "place_then_circular", "joint_chord")]
    r, units = local.Regions(held, reach=15.0), rng.integers(0, 12, sum(len(h[0]) for h in held))
    want = [(name, r.curve(name, units, 15.0, **params)) for name, params in runs]
    made, rows = local.Regions._grown, []
    monkeypatch.setattr(local.Regions, "_grown", lambda self, label, *rest: rows.append(len(label)) or made(self, label, *rest))
    got = r.curves(runs, units, 15.0)
    assert [name for name, _ in got] == [name for name, _ in want]
    for (_, g), (_, w) in zip(got, want, strict=True):
        assert [n for n, *_ in g] == [n for n, *_ in w] and len(g) > 3
        assert all(x == pytest.approx(y) for a, b in zip(g, w, strict=True) for x, y in zip(a[1:], b[1:], strict=True))
    calm, rough = (sum(len(h[0]) for h in held[i::2]) for i in (0, 1))
    assert len(rows) == 1 and rows[0] <= calm + len(runs) * rough
