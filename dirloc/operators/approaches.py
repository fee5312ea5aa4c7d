"""The five ways to group sightings into physical objects, and what they are compared under."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dirloc.functions import angles
from dirloc.operators import arcs, density, fuzzy, local, regions
from dirloc.plans.lineage import cut, settle
from dirloc.plans.metrics import Metrics

PLACE = ["x_mm", "y_mm"]

# The published tuned parameters. Reach in metres, angles in degrees.
PUBLISHED: dict[str, dict] = {
    "place_only": {"eps": 3.9, "min_pts": 2},
    "place_then_linear": {"eps": 13.5, "min_pts": 2, "max_angle": 34.2},
    "place_then_circular": {"eps": 10.7, "min_pts": 2, "max_angle": 27.5},
    "place_then_fuzzy": {"eps": 10.5, "min_pts": 2, "c": 2, "m": 8.3, "max_iter": 180, "min_impr": 0.4820},
    "joint_chord": {"eps": 11.0, "min_pts": 2, "max_angle": 40.8},
}
NAMES = list(PUBLISHED)


#: What every approach gives, with the columns that are carried along.
OUT = ["id", "sign_type", "cluster_id"]


def place_only(det: DataFrame, eps: float = 3.9, min_pts: int = 2, metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    """The baseline: place alone."""
    return density.dbscan(det, PLACE, eps * 1000, min_pts, metrics=metrics, carry=carry).select(*OUT, *(carry or []))


def two_step(det: DataFrame, eps: float, min_pts: int, max_angle: float, gap: str = "circular", order: str = "place_first", metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    """Place, then direction within each place; or the other way round. Noise of either step is noise."""
    if order == "angle_first":
        arc = cut(arcs.islands(det, ["sign_type"], radius=max_angle, min_pts=min_pts, circular=gap == "circular").where("arc_id is not null").select("id", "arc_id"))
        placed = density.dbscan(det.select("id", "sign_type", *PLACE).join(arc, "id"), PLACE, eps * 1000, min_pts, keys=["sign_type", "arc_id"])
        return det.select("id", "sign_type", *(carry or [])).join(placed.select("id", "cluster_id"), "id", "left").select(*OUT, *(carry or []))
    spots = _spots(det, eps, min_pts, metrics, carry)
    own = ["sign_type", *(carry or [])]
    found = arcs.islands(_facing(spots), ["spot"], radius=max_angle, min_pts=min_pts, circular=gap == "circular", carry=own)
    return _all(found.withColumnRenamed("arc_id", "cluster_id"), spots, carry)


def _spots(det: DataFrame, eps: float, min_pts: int, metrics: Metrics | None, carry: list[str] | None) -> DataFrame:
    """(id, sign_type, dir, carry, spot) of all sightings by the first step, which goes by place; spot is null for noise."""
    placed = density.dbscan(det, PLACE, eps * 1000, min_pts, metrics=metrics, carry=["dir", *(carry or [])])
    spots = cut(placed.select(*dict.fromkeys(["id", "sign_type", "dir", *(carry or [])]), F.col("cluster_id").alias("spot")))
    if metrics:
        metrics.count(rows=_facing(spots))
    return spots


def _facing(spots: DataFrame) -> DataFrame:
    """The sightings that are in a spot; what the second pass reads."""
    return spots.where("spot is not null")


def _all(found: DataFrame, spots: DataFrame, carry: list[str] | None) -> DataFrame:
    """What the second step gives and, as noise, what it did not read."""
    columns = [*OUT, *(carry or [])]
    return found.select(*columns).unionByName(spots.where("spot is null").withColumn("cluster_id", F.lit(None).cast("long")).select(*columns))


def place_then_linear(det: DataFrame, eps: float = 13.5, min_pts: int = 2, max_angle: float = 34.2, metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    """Directions on a line: an object that faces north is torn in two."""
    return two_step(det, eps, min_pts, max_angle, "linear", metrics=metrics, carry=carry)


def place_then_circular(det: DataFrame, eps: float = 10.7, min_pts: int = 2, max_angle: float = 27.5, metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    return two_step(det, eps, min_pts, max_angle, "circular", metrics=metrics, carry=carry)


def place_then_fuzzy(det: DataFrame, eps: float = 10.5, min_pts: int = 2, c: int = 2, m: float = 8.3, max_iter: int = 180, min_impr: float = 0.4820, unit: str = "rad", init: str = "even", metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    spots = _spots(det, eps, min_pts, metrics, carry)
    found = fuzzy.groups(_facing(spots), ["spot"], c=c, m=m, max_iter=max_iter, min_impr=min_impr, unit=unit, init=init, carry=["sign_type", *(carry or [])])
    return _all(found.withColumnRenamed("group_id", "cluster_id"), spots, carry)


def joint_chord(det: DataFrame, eps: float = 11.0, min_pts: int = 2, max_angle: float = 40.8, scale: float | None = None, metrics: Metrics | None = None, carry: list[str] | None = None) -> DataFrame:
    """One pass over place and direction together; a direction counts as a point of a circle of radius `scale` metres.

    By default the scale balances the two budgets.
    """
    s = angles.balance(eps, max_angle) if scale is None else scale
    return density.dbscan(det, PLACE, eps * 1000, min_pts, circle=("dir", s * 1000), metrics=metrics, carry=carry).select(*OUT, *(carry or []))


def run(name: str, det: DataFrame, **params) -> DataFrame:
    """(id, sign_type, cluster_id) by an approach's name; its published parameters where none are given.

    With `carry`, these columns of the sightings, too.
    """
    return {f.__name__: f for f in (place_only, place_then_linear, place_then_circular, place_then_fuzzy, joint_chord)}[name](det, **(PUBLISHED[name] | params))


def labels(name: str, det: DataFrame, **params) -> DataFrame:
    """As run(), computed; the tables on the way are gone."""
    return settle(det.sparkSession, lambda: run(name, det, **params))


def predictions(which: str | dict[str, dict], det: DataFrame, *, most_rows: int = regions.REGION, **params) -> DataFrame:
    """The predictions of an approach's clusters, computed; the tables on the way to them are gone.

    Of several approaches, each named with its own parameters, with `approach`. Regions lie apart, so all approaches
    cluster and predict them in one pass. Regions of more than `most_rows` rows, or with a row whose type or direction is
    not known, go through run(), and so do runs with more than two points for a core or that are set up otherwise.
    """
    runs = {name: PUBLISHED[name] | params | own for name, own in ({which: {}} if isinstance(which, str) else which).items()}
    out = settle(det.sparkSession, lambda: _predictions(runs, det, most_rows))
    return out.drop("approach") if isinstance(which, str) else out


#: What a run in memory takes.
TAKEN = {"eps", "min_pts", "max_angle", "c", "m", "max_iter", "min_impr"}
WHOLE = {"bigint", "int", "smallint", "tinyint"}


def _predictions(runs: dict[str, dict], det: DataFrame, most_rows: int) -> DataFrame:
    from dirloc.operators import summarize

    kinds = dict(det.dtypes)
    plain = {n: p for n, p in runs.items() if set(p) <= TAKEN and p["min_pts"] == 2 and {kinds["id"], kinds["sign_type"]} <= WHOLE}
    by_operators = lambda name, rows: settle(rows.sparkSession, lambda: summarize.predict(run(name, rows, carry=summarize.USED, **runs[name]))).withColumn("approach", F.lit(name))
    parts = [by_operators(n, det) for n in runs if n not in plain]
    if plain:
        told, rest = _in_memory({n: {k: v for k, v in p.items() if k != "min_pts"} for n, p in plain.items()}, det, most_rows)
        parts.append(told)
        rest = cut(rest)
        if not rest.isEmpty():
            parts += [by_operators(n, rest) for n in plain]
    return reduce(DataFrame.unionByName, parts)


def _in_memory(runs: dict[str, dict], det: DataFrame, most_rows: int) -> tuple[DataFrame, DataFrame]:
    """Predictions (approach, cluster_id, ...) in the regions that are worked on in memory, and the rows of the others."""
    reach = max(p["eps"] for p in runs.values())

    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in regions.chunks(batches):
            held = local.Regions([(ids, xy, d, t, 0) for ids, xy, d, t, _ in chunk], reach=reach)
            kind = np.array([unit[0] for *_, unit in chunk])
            for name, p in runs.items():
                label = held.cluster(name, centi=True, **p)
                least, region, x, y, d = held.predictions(label)
                n = np.unique(label[label >= 0], return_counts=True)[1]
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(n), pa.string()), *map(pa.array, (least, kind[region], x, y, d, n))], names=["approach", "cluster_id", "sign_type", "x_mm", "y_mm", "dir", "n_points"])

    told, rest = regions.each(det, regions.WIDE * reach * 1000, predict, "approach string, cluster_id long, sign_type long, x_mm double, y_mm double, dir double, n_points long", most_rows=most_rows)
    kinds = dict(det.dtypes)
    return told.withColumns({"cluster_id": F.col("cluster_id").cast(kinds["id"]), "sign_type": F.col("sign_type").cast(kinds["sign_type"])}), rest


def costs(det: DataFrame, names: list[str] = NAMES) -> DataFrame:
    """(approach, passes, rows, points, cells, links): what each approach reads and meets, as counted in a run of it.

    `rows` are those of all passes, `points` different places, `cells` and `links` the size of the graph of components.
    """
    rows = []
    for name in names:
        m = Metrics()
        run(name, det, metrics=m)
        rows.append((name, *(m.rows()[k] for k in ("passes", "rows", "points", "cells", "links"))))
    return det.sparkSession.createDataFrame(rows, "approach string, passes long, rows long, points long, cells long, links long")


def compare(det: DataFrame, truth: DataFrame, names: list[str] = NAMES, *, eps: float | None = None, **score) -> DataFrame:
    """A row of scores for each approach, at its published reach or at one that all share."""
    from dirloc.operators import evaluate

    def make() -> DataFrame:
        pred = predictions({name: {"eps": eps} if eps else {} for name in names}, det)
        return evaluate.score(pred, truth, keys=["approach"], runs=named(det.sparkSession, names), **score)

    out = settle(det.sparkSession, make)
    return out.select("approach", *[c for c in out.columns if c != "approach"])


def named(spark: SparkSession, names: list[str]) -> DataFrame:
    """A row for each approach."""
    return spark.range(1).select(F.explode(F.array(*map(F.lit, names))).alias("approach"))
