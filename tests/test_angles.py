import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from dirloc import queries
from dirloc.functions import angles, geo, sqlext
from dirloc.operators import local
from dirloc.sources import fixtures


def one(spark, c):
    return spark.range(1).select(c.alias("v")).first()["v"]


@pytest.mark.parametrize(("a", "b", "gap"), [(350, 10, 20), (10, 350, 20), (0, 180, 180), (0, 181, 179), (90, 90, 0), (359, 0, 1), (-10, 10, 20), (370, 350, 20)])
def test_gap_wraps_at_north(spark, a, b, gap):
    assert one(spark, angles.circ_gap(F.lit(a), F.lit(b))) == gap
    assert local.circ(a, b) == gap


@given(st.floats(0, 360), st.floats(0, 360), st.floats(0, 360))
@settings(max_examples=200, deadline=None)
def test_gap_is_symmetric_bounded_and_turns(a, b, t):
    g = local.circ(a, b)
    assert 0 <= g <= 180 and g == local.circ(b, a) and abs(local.circ(a + t, b + t) - g) < 1e-6


def test_chords():
    assert angles.chord(45) == pytest.approx(0.7654, abs=1e-4)
    assert angles.chord(90) == pytest.approx(math.sqrt(2))
    assert angles.chord(200) == angles.chord(180) == 2
    assert angles.chord(90) / angles.chord(45) < 2  # arcs 1 : 2, chords not
    with pytest.raises(ValueError):
        angles.chord(0)


@given(st.floats(0.01, 180), st.floats(0.01, 180))
def test_chords_order_as_angles(a, b):
    if abs(a - b) > 1e-6:
        assert (a < b) == (angles.chord(a) < angles.chord(b))


@pytest.mark.parametrize(("a", "s"), [(355, 0), (0, 0), (4.99, 0), (5, 1), (354.99, 35), (360, 0), (-10, 35)])
def test_sectors(spark, a, s):
    assert one(spark, angles.sector(F.lit(float(a)))) == s


def test_opposite(spark):
    assert one(spark, angles.opposite(F.lit(270))) == 90


def test_pixel_error(spark):
    at = lambda d, e: one(spark, geo.pixel_error(F.lit(float(d)), F.lit(float(e)), 2400.0))
    assert at(100, 4) == pytest.approx(20.0) and at(30, 5) == pytest.approx(2.0)


def test_plane_round_trip(spark):
    x, y = geo.to_plane(F.lit(57.05), F.lit(9.92), 57.0, 9.9)
    lat, lon = geo.to_latlon(x, y, 57.0, 9.9)
    assert one(spark, lat) == pytest.approx(57.05, abs=1e-7) and one(spark, lon) == pytest.approx(9.92, abs=1e-7)
    d = one(spark, geo.haversine(F.lit(57.0), F.lit(9.9), F.lit(57.05), F.lit(9.92)))
    assert d == pytest.approx(math.hypot(one(spark, x), one(spark, y)) / 1000, rel=1e-3)


def test_heading_of_first_still_and_broken(spark):
    rows = [(1, 0, 0, 0), (1, 1, 0, 10), (1, 2, 0, 10), (1, 3, -10, 10), (2, 0, 5, 5)]
    df = spark.createDataFrame(rows, "trip_id int, ts int, cam_x_mm long, cam_y_mm long")
    got = {(r.trip_id, r.ts): r.heading for r in geo.heading(df).collect()}
    assert got == {(1, 0): 0, (1, 1): 0, (1, 2): 0, (1, 3): 270, (2, 0): None}
    plain = {(r.trip_id, r.ts): r.heading for r in geo.heading(df, first=None, still=None).collect()}
    assert plain[1, 0] is None and plain[1, 2] is None


def test_sql_functions(spark):
    sqlext.register(spark)
    assert tuple(spark.sql("select circ_gap(350, 10), lin_gap(350, 10), opposite(270), sector(355, 36), sector_mid(35, 36), round(chord(90), 6)").first()) == (20, 340, 90, 0, 350, round(math.sqrt(2), 6))
    spark.createDataFrame([(1, 0.0), (2, 2.0), (3, 180.0)], "id long, dir double").createOrReplaceTempView("dirs")
    got = {r.id: r.group_no for r in spark.sql("select * from fuzzy_arcs(table(dirs) with single partition, 2, 2.0)").collect()}
    assert got[1] == got[2] != got[3]


def test_angle_queries_have_a_row_for_each_sighting(spark, sf):
    ids = {r.id: r.dir for r in fixtures.detections(spark, sf).select("id", "dir").collect()}
    for query, left_out in ((queries.circ_gap_pairs, 0), (queries.unit_points, 0), (queries.chord_table, sum(d == 0 for d in ids.values()))):
        got = query(spark, sf).collect()
        assert len({r.id for r in got}) == len(got) == len(ids) - left_out
