"""The mix on small tables: exact words of small sources, the order of rows, rows without an id."""

from pyspark.sql import functions as F

from dirloc.llm import mixing

SCHEMA = "doc_id long, text string, source string"


def made(spark, per_source, words=20):
    rows = [(1000 * k + i, " ".join(f"w{j}" for j in range(words)), s) for k, (s, n) in enumerate(per_source.items()) for i in range(n)]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


def test_small_sources_meet_their_targets_at_any_slot_size(spark, monkeypatch):
    monkeypatch.setattr(mixing, "MOST_SLOTS", 16)
    docs = made(spark, {"a": 200, "b": 2, "c": 40, "d": 1})
    got = mixing.judge(docs).groupBy("source_size", "target").agg(F.sum("taken").alias("taken")).collect()
    assert len(got) == 4 and all(abs(r.taken - r.target) <= 0.5 for r in got)
    slots = mixing.assemble(docs)
    assert slots.agg(F.sum(F.col("end") - F.col("first"))).first()[0] == sum(r.taken for r in got)


def test_repeats_lie_apart(spark):
    docs = made(spark, {"a": 60, "b": 10})
    ids = [r.doc_id for r in mixing.mixed(docs).collect()]
    twice = {i for i in ids if ids.count(i) > 1}
    assert twice and all(x != y for x, y in zip(ids, ids[1:]))
    part = ids[: len(ids) // 2]
    assert 0.4 < sum(i >= 1000 for i in part) / sum(i >= 1000 for i in ids) < 0.6  # the first half is mixed as the whole


def test_rows_without_an_id_or_of_one_id_stay(spark):
    rows = [(None, f"x{i} " + "word " * 30, "a") for i in range(3)] + [(7, "one text " * 15, "a"), (7, "another text " * 15, "a")]
    docs = spark.createDataFrame(rows, SCHEMA)
    assert mixing.mixed(docs).select("text").distinct().count() == 5
