"""The five approaches against the numpy reference, worked examples and invariants."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from dirloc import queries
from dirloc.operators import approaches, arcs, cells, density, evaluate, fuzzy, local, prep, split, summarize, trips
from dirloc.plans import metrics
from dirloc.plans.lineage import cut
from dirloc.sources import fixtures
from dirloc.sources.tables import validate

SCHEMA = "id long, sign_type long, x_mm long, y_mm long, dir long"


@pytest.fixture(scope="module", params=["calm", "rough"])
def world(request, spark, sf):
    return request.param, cut(fixtures.detections(spark, sf, request.param)), cut(fixtures.truths(spark, sf, request.param))


def labels(df):
    return {r.id: r.cluster_id for r in df.collect()}


def reference(pdf, name, **params):
    out = {}
    for _, g in pdf.groupby("sign_type"):
        got = local.cluster(name, g.id.to_numpy(), g[["x_mm", "y_mm"]].to_numpy(), g.dir.to_numpy(), **params)
        out.update({i: None if c < 0 else int(c) for i, c in zip(g.id, got, strict=True)})
    return out


# F1 of each layout, as an independent prototype gave it.
F1 = {
    "calm": {"place_then_circular": 0.9362, "joint_chord": 0.9362, "place_then_linear": 0.8627, "place_only": 0.8587, "place_then_fuzzy": 0.8205},
    "rough": {"place_then_circular": 0.9288, "joint_chord": 0.9337, "place_then_linear": 0.9072, "place_only": 0.8519, "place_then_fuzzy": 0.8307},
}


@pytest.mark.parametrize("name", approaches.NAMES)
def test_approach(world, name):
    layout, det, truth = world
    got = cut(approaches.run(name, det))
    assert labels(got) == reference(det.toPandas(), name, **approaches.PUBLISHED[name])
    s = evaluate.score(summarize.predict(got, det), truth).first()
    assert s.f1 == pytest.approx(F1[layout][name], abs=1e-4)
    assert s.tp <= min(s.tp + s.fp, 200) and s.rmse_ang >= s.mae_ang and s.rmse_loc_m >= s.mae_loc_m


def test_more_than_two_points_for_a_core(world):
    _, det, _ = world
    p = det.toPandas()
    assert labels(approaches.place_only(det, 3.9, 4)) == reference(p, "place_only", eps=3.9, min_pts=4)
    assert labels(approaches.two_step(det, 6.0, 4, 12.0)) == reference(p, "place_then_circular", eps=6.0, min_pts=4, max_angle=12.0)
    assert labels(approaches.two_step(det, 10.7, 2, 27.5, "circular", "angle_first")) == reference(p, "place_then_circular", eps=10.7, max_angle=27.5, order="angle_first")
    assert labels(approaches.joint_chord(det, 11.0, 4, 40.8)) == reference(p, "joint_chord", eps=11.0, min_pts=4, max_angle=40.8)


def test_matching_equals_one_loop(world):
    _, det, truth = world
    pred = summarize.predict(cut(approaches.run("place_only", det)), det).toPandas().sort_values("cluster_id")
    t = truth.toPandas()
    want = {}
    for ty, g in pred.groupby("sign_type"):
        tt = t[t.sign_type == ty][["sign_id", "x_mm", "y_mm", "dir"]].to_numpy(float)
        for c, k, _, _ in local.match(list(g[["cluster_id", "x_mm", "y_mm", "dir"]].itertuples(index=False, name=None)), tt, 15.0):
            want[c] = int(tt[k, 0])
    spark = det.sparkSession
    got = evaluate.match(spark.createDataFrame(pred), truth).where("sign_id is not null").collect()
    assert {r.cluster_id: r.sign_id for r in got} == want
    assert len({r.sign_id for r in got}) == len(got)
    frame = cut(spark.createDataFrame(pred))
    c = evaluate.candidates(frame, truth).toPandas()
    for order, turn in (("cluster_id", c.cluster_id), ("size", -c.n_points), ("best", 0 * c.cluster_id)):
        taken, by_hand = set(), {}
        for r in c.assign(turn=turn).sort_values(["turn", "score", "cluster_id", "sign_id"] if order == "best" else ["turn", "cluster_id", "score", "sign_id"]).itertuples():
            if r.cluster_id not in by_hand and r.sign_id not in taken:
                by_hand[r.cluster_id] = r.sign_id
                taken.add(r.sign_id)
        for one_task in (evaluate.ONE_TASK, 0):  # in one task, and by rounds alone
            m = evaluate.match(frame, truth, order=order, one_task=one_task).where("sign_id is not null").collect()
            assert {r.cluster_id: r.sign_id for r in m} == by_hand


def test_north_is_torn_only_on_a_line(spark):
    det = spark.createDataFrame([(i, 0, 100 * i, 0, d) for i, d in enumerate([350, 352, 8, 10])], SCHEMA)
    assert len(set(labels(approaches.place_then_linear(det)).values())) == 2
    assert len(set(labels(approaches.place_then_circular(det)).values())) == 1


def test_opposite_signs_at_one_spot(spark):
    det = spark.createDataFrame([(i, 0, 10 * i, 0, d) for i, d in enumerate([0, 1, 180, 181])], SCHEMA)
    assert len(set(labels(approaches.place_only(det)).values())) == 1
    for name in approaches.NAMES[1:]:
        assert len(set(labels(approaches.run(name, det)).values())) == 2, name


def test_a_crowd_at_one_sign_makes_few_edges(spark, monkeypatch):
    """Pairs of cells, not of sightings: 10^5 sightings of one sign, and a crowd just out of its reach."""
    monkeypatch.setattr(cells, "DIRECT", 16)
    i = F.col("id")
    far = spark.range(2 * 251 * 200).select("id", F.lit(0).cast("long").alias("sign_type"), (16 * (i % 251) + 7901 * (i % 2)).alias("x_mm"), (20 * (F.floor(i / 502))).alias("y_mm"), (i % 30).alias("dir"))
    for eps, found in ((3.9, 2), (3.901, 1)):  # the crowds are 3.901 m apart
        m = metrics.Metrics()
        got = density.dbscan(far, ["x_mm", "y_mm"], eps * 1000, 2, metrics=m)
        assert got.agg(F.countDistinct("cluster_id")).first()[0] == found
        assert m.rows()["points"] > 90_000 and m.rows()["cell_pairs"] < 100 and m.rows()["links"] < 100


@pytest.mark.parametrize("min_pts", [2, 4])
def test_halving_finds_what_trying_all_finds(world, monkeypatch, min_pts):
    _, det, _ = world
    want = [labels(approaches.joint_chord(det, 11.0, min_pts, 40.8)), labels(approaches.place_only(det, 3.9, min_pts))]
    monkeypatch.setattr(cells, "DIRECT", 0)
    assert [labels(approaches.joint_chord(det, 11.0, min_pts, 40.8)), labels(approaches.place_only(det, 3.9, min_pts))] == want


def test_reach_includes_its_bound_and_noise_is_null(spark):
    det = spark.createDataFrame([(1, 0, 0, 0, 0), (2, 0, 3900, 0, 0), (3, 0, 7801, 0, 0), (4, 1, 0, 0, 0)], SCHEMA)
    assert labels(approaches.place_only(det)) == {1: 1, 2: 1, 3: None, 4: None}


def test_duplicates_are_points_with_weight(spark):
    det = spark.createDataFrame([(1, 0, 5, 5, 0), (2, 0, 5, 5, 0), (3, 0, 5, 5, 9)], SCHEMA)
    assert set(labels(approaches.place_only(det)).values()) == {1}
    assert set(labels(approaches.joint_chord(det)).values()) == {1}


def test_empty_input(spark):
    det = spark.createDataFrame([], SCHEMA)
    for name in approaches.NAMES:
        assert approaches.run(name, det).count() == 0


def test_wide_angle_is_one_arc(spark):
    det = spark.createDataFrame([(i, 0, 0, 0, 90 * i) for i in range(4)], SCHEMA)
    got = arcs.islands(det, ["sign_type"], radius=180, min_pts=2, circular=True).collect()
    assert {r.arc_id for r in got} == {0}


def test_larger_reach_coarsens(world):
    _, det, _ = world
    small, large = labels(approaches.place_only(det, 3.9)), labels(approaches.place_only(det, 10.7))
    inside = {}
    for i, c in small.items():
        if c is not None:
            assert inside.setdefault(c, large[i]) == large[i] is not None


def test_sector_tie_takes_the_first(spark):
    d = spark.createDataFrame([(1, 200), (1, 10), (1, 12), (1, 201)], "k int, dir long")
    assert summarize.main_sector(d, ["k"]).first().sector == 1


def test_validate(spark):
    det = spark.createDataFrame([(1, 0, 0, 0, 360.0), (2, 0, None, 0, 1.0), (3, 0, 0, 0, float("nan")), (4, 0, 0, 0, -10.0)], "id long, sign_type long, x_mm long, y_mm long, dir double")
    assert {r.id: r.dir for r in validate(det, on_bad="drop").collect()} == {1: 0.0, 4: 350.0}
    with pytest.raises(Exception, match="null or non-finite"):
        validate(det).collect()


def test_funnel(spark, sf):
    raw = fixtures.detections_raw(spark, sf)
    got = {r.stage: r.n for r in prep.funnel(raw, fixtures.corrections(raw)).collect()}
    assert got == {"raw": 5999, "confident": 3271, "near": 1935, "corrected": 1894, "retyped": 15}


def test_split_keeps_apart(world):
    _, det, truth = world
    s = cut(split.by_separation(det, truth))
    assert split.violations(s, det, truth).count() == 0
    assert s.groupBy("component").agg(F.countDistinct("split").alias("n")).where("n > 1").count() == 0
    share = {r.split: r.n_truth for r in split.report(s).where("sign_type is null and split is not null").collect()}
    assert sum(share.values()) == 200 and share["train"] > share["test"]


def test_trip_curve_settles(world):
    _, det, truth = world
    got = {r.n_trips: r.f1 for r in trips.curve(det, cut(approaches.run("place_then_circular", det)), truth).collect()}
    assert got[1] < got[2] <= max(got.values()) and max(got.values()) - got[2] < 0.1


def test_fuzzy_never_exceeds_its_centres(world):
    _, det, _ = world
    spot = labels(approaches.place_only(det, 10.5))
    found = labels(approaches.run("place_then_fuzzy", det))
    by = {}
    for i, c in spot.items():
        if c is not None:
            by.setdefault(c, set()).add(found[i])
    assert max(map(len, by.values())) == 2


def fuzzy_by_hand(degrees, c, m, max_iter, min_impr):
    """Memberships and centres one number at a time."""
    import math

    theta = [math.radians(d) for d in degrees]
    turn = lambda x: x - 2 * math.pi * math.floor(x / (2 * math.pi))
    gap = lambda t, mu: turn(t - mu + math.pi) - math.pi
    centres, last, shares = [(j + 0.5) * 2 * math.pi / c for j in range(c)], None, []
    for _ in range(max_iter):
        shares = []
        for t in theta:
            d = [abs(gap(t, mu)) for mu in centres]
            if min(d) < 1e-12:
                u = [1.0 if x < 1e-12 else 0.0 for x in d]
                u = [x / sum(u) for x in u]
            else:
                u = [1 / sum((x / y) ** (2 / (m - 1)) for y in d) for x in d]
            shares.append(u)
        cost = sum(u[j] ** m * gap(t, centres[j]) ** 2 for t, u in zip(theta, shares, strict=True) for j in range(c))
        for j in range(c):
            total = sum(u[j] ** m for u in shares)
            if total > 0:
                centres[j] = turn(centres[j] + sum(u[j] ** m * gap(t, centres[j]) for t, u in zip(theta, shares, strict=True)) / total)
        if last is not None and abs(last - cost) < min_impr:
            break
        last = cost
    return [max(range(c), key=lambda j: (round(u[j], 9), -j)) for u in shares]


@pytest.mark.parametrize("c", [1, 2, 3])
def test_fuzzy_by_hand(c):
    rng = np.random.default_rng(8)
    for m, impr in ((8.3, 0.482), (2.0, 1e-4), (1.5, 1e-3)):
        for _ in range(6):
            d = np.concatenate([rng.normal(rng.uniform(0, 360), 12, 9), rng.normal(rng.uniform(0, 360), 12, 5)]).round(2) % 360
            assert fuzzy.fit(d, np.ones(len(d)), c=c, m=m, max_iter=60, min_impr=impr).tolist() == fuzzy_by_hand(d.tolist(), c, m, 60, impr)


def test_agreement(spark):
    a = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 2)], "id int, cluster_id int")
    assert tuple(evaluate.agreement(a, a).first()) == (4, 1.0, 1.0)
    b = spark.createDataFrame([(1, 1), (2, 2), (3, 1), (4, 2)], "id int, cluster_id int")
    assert evaluate.agreement(a, b).first().adjusted_rand == pytest.approx(-0.5)


def test_general_dimensions(spark):
    rng = np.random.default_rng(0)
    pts = rng.uniform(0, 1, (150, 3))
    df = spark.createDataFrame([(i, 0, *map(float, p)) for i, p in enumerate(pts)], "id long, sign_type int, a double, b double, c double")
    got = labels(density.dbscan(df, ["a", "b", "c"], 0.12, 3))
    near = ((pts[:, None] - pts[None]) ** 2).sum(2) <= 0.12**2
    want = local._labels(near, np.arange(150), 3)
    assert got == {i: None if c < 0 else int(c) for i, c in enumerate(want)}


@pytest.mark.parametrize("order", ["cluster_id", "size", "best"])
def test_matching_region_by_region(spark, sf, order):
    det, truth = queries.det(spark, sf, "rough"), fixtures.truths(spark, sf, "rough")
    pred = approaches.predictions("place_only", det)
    rows = lambda one_task: sorted(evaluate.match(pred, truth, order=order, one_task=one_task).collect(), key=str)
    assert rows(20) == rows(1 << 30)
    dealt = evaluate.matched(evaluate.candidates(pred, truth), order=order, one_task=20)
    assert dealt.rdd.getNumPartitions() > 1
