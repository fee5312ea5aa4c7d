"""Predictions of all approaches in one pass, and what queries of all approaches cost the driver."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from dirloc import queries
from dirloc.operators import approaches, evaluate, local, summarize
from dirloc.plans.lineage import cut
from dirloc.sources import fixtures

COLUMNS = ["cluster_id", "sign_type", "x_mm", "y_mm", "dir", "n_points"]


def rows(df):
    return sorted(tuple(r) for r in df.select(*COLUMNS).collect())


@pytest.fixture(scope="module")
def world(spark, sf):
    return queries.det(spark, sf, "rough"), cut(fixtures.truths(spark, sf, "rough"))


def test_all_at_once_as_one_by_one(world):
    """In memory, and with larger regions through the DataFrame operators; some sightings have no place."""
    det, _ = world
    det = cut(det.withColumns({"x_mm": F.when(F.col("id") % 97 > 0, F.col("x_mm")), "dir": F.col("dir") + 0.25}))
    runs = {"place_only": {}, "place_then_linear": {"max_angle": 26.997}, "place_then_circular": {"max_angle": 26.997}, "place_then_fuzzy": {"eps": 12.5}, "joint_chord": {}}
    whole, mixed = (cut(approaches.predictions(runs, det, most_rows=n)) for n in (4000, 30))
    for name, p in runs.items():
        want = rows(summarize.predict(cut(approaches.run(name, det, **p)), det))
        for got in (whole, mixed):
            assert rows(got.where(F.col("approach") == name)) == want


@pytest.mark.parametrize("query, most", [("angle_outliers", 60), ("centres_at_junction", 60), ("leaderboard", 60), ("scores_all_rough", 60), ("tuned_scores", 130)])
def test_jobs_do_not_go_with_approaches(spark, sf, query, most):
    """Every job leaves plans, code and tables on the driver."""
    made = spark.sparkContext._jsc.sc().dagScheduler().numTotalJobs
    before = made()
    more = {"patience": 20} if query == "tuned_scores" else {}
    assert len({r.approach for r in queries.QUERIES[query](spark, sf, **more).collect()}) == 5
    assert made() - before <= most


def test_an_approach_without_predictions_has_its_row(world):
    det, truth = world
    far = cut(det.dropDuplicates(["planted_sign"]).withColumn("x_mm", F.col("id") * 1000))
    got = approaches.compare(far, truth).collect()
    assert {(r.approach, r.tp, r.fp, r.fn, r.f1) for r in got} == {(n, 0, 0, truth.count(), None) for n in approaches.NAMES}
    by = approaches.compare(det, truth, ["place_only", "joint_chord"], by="sign_type").collect()
    want = evaluate.score(approaches.predictions("joint_chord", det), truth, by="sign_type").collect()
    key = lambda r: (r.sign_type is None, r.sign_type)
    assert [(r.sign_type, r.tp, r.fp, r.fn) for r in sorted((r for r in by if r.approach == "joint_chord"), key=key)] == [(r.sign_type, r.tp, r.fp, r.fn) for r in sorted(want, key=key)]


def test_directions_count_in_hundredths():
    """As the operator's: a gap of 27 degrees is within 26.997, which rounds to it; one of 27.01 is not."""
    r = local.Regions([(np.arange(4), np.zeros((4, 2)), np.array([0.0, 27.0, 100.0, 127.01]), np.zeros((0, 4)), 0)])
    assert r.cluster("place_then_circular", eps=1.0, max_angle=26.997, centi=True).tolist() == [0, 0, -1, -1]
