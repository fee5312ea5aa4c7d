import numpy as np
import pytest
from pyspark.sql import functions as F

from dirloc.operators import components
from dirloc.streaming import live
from dirloc.operators import approaches
from dirloc.plans import lineage
from dirloc.sources import fixtures
from dirloc.sources.tables import table


@pytest.mark.parametrize("local", [True, False])
def test_components(spark, local):
    rng = np.random.default_rng(3)
    e = [(int(a), int(b)) for a, b in rng.integers(0, 60, (40, 2))] + [(1, None), (None, 2), (7, 7)]
    name = {i: i for i in range(60)}
    for _ in range(60):
        for a, b in e:
            if a is not None and b is not None:
                name[a] = name[b] = min(name[a], name[b])
    linked = {x for a, b in e if a is not None and b is not None and a != b for x in (a, b)}
    got = {r.vertex: r.component for r in components.label(spark.createDataFrame(e, "a long, b long").repartition(3), local=local).collect()}
    assert got == {v: name[v] for v in linked}


@pytest.mark.parametrize("local", [True, False])
def test_plan_of_a_long_chain_stays_small(spark, local, monkeypatch):
    """Chains, stars and a hub, through rounds of joins: one result, whose plan has few joins."""
    monkeypatch.setattr(components, "HEAVY", 20)
    rng = np.random.default_rng(4)
    chain = rng.permutation(200)
    e = [(int(a), int(b)) for a, b in zip(chain, chain[1:], strict=False)]
    e += [(1000, 1000 + i) for i in range(1, 90)] + [(2000 + i, 1500) for i in range(90)] + [(1500, 1003)]
    df = components.label(spark.createDataFrame(e, "a long, b long").repartition(3), local=local, small=10)
    got = {r.vertex: r.component for r in df.collect()}
    assert got == {v: 0 if v < 200 else 1000 for a, b in e for v in (a, b)}
    assert df._jdf.queryExecution().optimizedPlan().toString().count("Join") == 0


def test_no_edges(spark):
    assert components.label(spark.createDataFrame([], "a long, b long")).count() == 0


def test_clusters_grow_to_the_batch_result(spark, sf):
    det = lineage.cut(fixtures.detections(spark, sf).where("sign_type < 3"))
    c = live.Clusters(spark, f"{lineage.shared_dir(spark)}/live-{np.random.default_rng().integers(1 << 30)}", 3.9)
    for k in range(3):
        c.add(det.where(F.pmod(F.xxhash64("id"), F.lit(3)) == k), k)
    got = {r.id: r.cluster_id for r in c.labels(2).collect()}
    assert got == {r.id: r.cluster_id for r in approaches.place_only(det).collect()}


def test_stream_counts_equal_batch(spark, sf, tmp_path):
    e = table(spark, sf, "events")
    s = live.read(spark, sf, e.schema, glob="events.parquet")
    q = live.type_counts(live.once(s, late="400 days"), "1 day").writeStream.format("memory").outputMode("complete").queryName("counts").option("checkpointLocation", str(tmp_path)).trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    assert sorted(map(tuple, spark.table("counts").collect())) == sorted(map(tuple, live.type_counts(e, "1 day").collect()))
