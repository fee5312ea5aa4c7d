"""Joins with heavy keys; folders; headings with pauses; what the checker of splits finds."""

from pathlib import Path

import pytest
from pyspark.sql import functions as F

from dirloc.functions import geo
from dirloc.operators import split
from dirloc.plans import joins, lineage
from dirloc.streaming import live


@pytest.mark.parametrize("how", ["inner", "left", "left_semi"])
def test_split_join(spark, how):
    left = spark.createDataFrame([(i % 7 if i % 2 else 1, i) for i in range(200)] + [(None, -1)], "k int, v int")
    right = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c"), (9, "d")], "k int, name string")
    want = sorted(left.join(right, "k", how).collect(), key=str)
    got = joins.split(left, right, ["k"], how=how, heavy=50)
    assert "Broadcast" in got._jdf.queryExecution().executedPlan().toString()
    assert sorted(got.collect(), key=str) == want
    assert sorted(joins.split(left, right, ["k"], how=how, heavy=1000).collect(), key=str) == want


def test_heading_carries_nothing_over_a_pause(spark):
    rows = [("a", t, x, 0) for t, x in ((0, 0), (10, 5), (20, 5), (10_020, 5), (10_030, 5), (10_040, 9))]
    df = spark.createDataFrame(rows, "trip_id string, s long, cam_x_mm long, cam_y_mm long").withColumn("ts", F.timestamp_seconds("s"))
    got = {r.s: r.heading for r in geo.heading(df, max_gap_s=60).collect()}
    assert got == {0: 90.0, 10: 90.0, 20: 90.0, 10_020: None, 10_030: None, 10_040: 90.0}
    alone = spark.createDataFrame([("a", 0, 0, 0), ("a", 10, 0, 5), ("a", 10_000, 0, 9)], "trip_id string, s long, cam_x_mm long, cam_y_mm long").withColumn("ts", F.timestamp_seconds("s"))
    assert {r.s: r.heading for r in geo.heading(alone, max_gap_s=60).collect()} == {0: 0.0, 10: 0.0, 10_000: None}
    assert {r.s: r.heading for r in geo.heading(alone).collect()} == {0: 0.0, 10: 0.0, 10_000: 0.0}


def test_checker_sees_a_truth_in_another_part(spark):
    det = spark.createDataFrame([(1, 0, 0, 0)], "id long, sign_type long, x_mm long, y_mm long")
    truth = spark.createDataFrame([(7, 0, 10_000, 0)], "sign_id long, sign_type long, x_mm long, y_mm long")
    apart = spark.createDataFrame([(1, False, "train"), (7, True, "test")], "id long, is_truth boolean, split string")
    got = split.violations(apart, det, truth).collect()
    assert [(r.n_splits, r.n_truth, r.n_points) for r in got] == [(2, 1, 1)]
    assert split.violations(apart.withColumn("split", F.lit("train")), det, truth).count() == 0


def test_clusters_never_start_again_silently(spark):
    c = live.Clusters(spark, f"{lineage.shared_dir(spark)}/live-gap", 3.9)
    new = spark.createDataFrame([(1, 0, 0, 0, 0)], "id long, sign_type long, x_mm long, y_mm long, dir long")
    c.add(new, 0)
    with pytest.raises(FileNotFoundError):
        c.add(new, 2)


class Elsewhere:
    """A session on a cluster with no shared folder named."""

    class sparkContext:
        master = "spark://host:7077"

        @staticmethod
        def getCheckpointDir():
            return None

    class conf:
        @staticmethod
        def get(name, default):
            return default


def test_a_cluster_needs_a_shared_folder():
    with pytest.raises(RuntimeError, match="checkpoint"):
        lineage.shared_dir(Elsewhere())


def test_settled_leaves_only_its_result(spark):
    shared = Path(lineage.shared_dir(spark).removeprefix("file:").replace("//", "/"))
    before, seen = set(shared.glob("cut-*")), []

    def make():
        seen.append(lineage.cut(spark.range(10)))
        inner = lineage.settle(spark, lambda: lineage.cut(seen[0].selectExpr("id * 2 as id")).where("id > 4"))
        return inner.join(seen[0], "id")

    got = lineage.settle(spark, make)
    assert sorted(r.id for r in got.collect()) == [6, 8]
    assert len(set(shared.glob("cut-*")) - before) == 1  # the tables on the way are gone


def test_split_leaves_the_right_side_alone_without_heavy_keys(spark):
    """Nothing of `right` is computed to find that no key is heavy; with heavy keys it is not shuffled to find them."""
    fail = F.raise_error(F.lit("touched"))
    left = spark.range(100).select((F.col("id") % 10).alias("k"))
    right = spark.range(10).select(F.col("id").alias("k"), F.when(F.col("id") >= 0, fail).cast("string").alias("v"))
    assert joins.split(left, right, ["k"]).columns == ["k", "v"]
    plain = spark.range(10).select(F.col("id").alias("k"), F.col("id").cast("string").alias("v"))
    assert joins.split(left, plain, ["k"], heavy=5).count() == 100
