"""Predictions against surveyed truth: candidates, one-to-one matching, counts and errors."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.functions import angles
from dirloc.operators import components, grid, local
from dirloc.plans.lineage import cut

MAX_DIST = 15.0


def candidates(pred: DataFrame, truth: DataFrame, max_dist: float = MAX_DIST, *, keys: list[str] | None = None) -> DataFrame:
    """Truths of a prediction's type within `max_dist` metres, scored by angle over 180 plus distance over `max_dist`.

    `keys` are further columns of the predictions, for independent runs side by side.
    """
    keys = keys or []
    met = grid.near(pred, truth.select("sign_id", "sign_type", "x_mm", "y_mm", "dir"), keys=["sign_type"], coords=["x_mm", "y_mm"], eps=max_dist * 1000)
    ang = angles.circ_gap("l_dir", "r_dir").cast("double")
    loc = F.sqrt("d2") / 1000
    return met.select(
        *[F.col(f"l_{k}").alias(k) for k in keys],
        F.col("l_cluster_id").alias("cluster_id"),
        F.col("l_sign_type").alias("sign_type"),
        F.col("l_n_points").alias("n_points"),
        F.col("r_sign_id").alias("sign_id"),
        ang.alias("d_ang"),
        loc.alias("d_loc_m"),
        (ang / 180 + loc / max_dist).alias("score"),
    )


#: So many candidates (a few megabytes) are matched by one task. Of more, each region's are; only regions of more than
#: that are first cut down by rounds of joins.
ONE_TASK = 200_000
def _loop(keys: list[str]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Candidates in their order; each is a match if both its ends are free."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        c = table.sort_by([(k, "ascending") for k in ("turn", "tie", "score", "cluster_id", "sign_id")])
        ends = c.select([*keys, "cluster_id", "sign_id"]).to_pandas()
        pred, truth = (ends.groupby([*keys, e], sort=False, dropna=False).ngroup().to_numpy() for e in ("cluster_id", "sign_id"))
        yield from c.take(local.take_turns(pred, truth)).combine_chunks().to_batches()

    return run


def match(pred: DataFrame, truth: DataFrame, max_dist: float = MAX_DIST, *, order: str = "cluster_id", keys: list[str] | None = None, one_task: int = ONE_TASK) -> DataFrame:
    """(keys, cluster_id, sign_type, sign_id, d_ang, d_loc_m, score); sign_id is null where no truth was left.

    Predictions take turns, by `order`: "cluster_id", "size" (the largest first) or "best" (the best scores first), and
    take their best truth that is free.
    """
    keys = keys or []
    c = candidates(pred, truth, max_dist, keys=keys)
    won = matched(c, order=order, keys=keys, one_task=one_task).select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("cluster_id").alias("_c"), "sign_id", "d_ang", "d_loc_m", "score")
    on = F.col("cluster_id") == F.col("_c")
    for k in keys:
        on = on & (F.col(k) == F.col(f"_{k}"))
    return pred.select(*keys, "cluster_id", "sign_type").join(won, on, "left").select(*keys, "cluster_id", "sign_type", "sign_id", "d_ang", "d_loc_m", "score")


def matched(c: DataFrame, *, order: str = "cluster_id", keys: list[str] | None = None, one_task: int = ONE_TASK) -> DataFrame:
    """Of a table by candidates(), those that are matches: (keys, cluster_id, sign_id, d_ang, d_loc_m, score, ...).

    All candidates stand in one order, by turn and score. One that comes first among the candidates of its prediction and
    first among those of its truth is a match whatever becomes of the others, so all such candidates are committed at
    once and what they rule out is dropped, again and again; the result is that of one loop over all. Candidates of
    different regions, which no chain of candidates links, do not bear on each other: each region is one task's, where
    it holds no more than `one_task` of them; larger ones are first cut down by rounds of joins.
    """
    keys = keys or []
    turn = {"cluster_id": F.col("cluster_id").cast("long"), "size": -F.col("n_points").cast("long"), "best": F.lit(0).cast("long")}[order]
    columns = [*keys, "cluster_id", "sign_id", "d_ang", "d_loc_m", "score"]
    tie = F.lit(0).cast("long") if order == "best" else F.col("cluster_id").cast("long")
    left = cut(c.select(*columns, turn.alias("turn"), tie.alias("tie")))
    n = left.count()
    if n <= one_task:
        return left.coalesce(1).mapInArrow(_loop(keys), left.schema)
    if not one_task:
        return _rounds(left, keys, 0)
    placed = cut(_regions(left))
    large = cut(placed.groupBy("region").agg(F.count("*").alias("k")).where(F.col("k") > one_task))
    if not large.isEmpty():
        wide = placed.join(F.broadcast(large.select("region")), "region", "left_semi").drop("region")  # fewer regions than rows / one_task
        placed = placed.join(F.broadcast(large.select("region")), "region", "left_anti")
        rest = _rounds(cut(wide), keys, one_task)
    few = placed.repartition(math.ceil(n / one_task), "region").drop("region").mapInArrow(_loop(keys), left.schema)
    return few if large.isEmpty() else few.unionByName(rest)


def _regions(left: DataFrame) -> DataFrame:
    """Candidates with `region`, which is the same for all that a chain of candidates links."""
    ends = [F.xxhash64(F.lit(i), F.col(e)).alias(s) for i, (e, s) in enumerate((("cluster_id", "a"), ("sign_id", "b")))]  # a clash only joins regions
    named = components.label(left.select(*ends).distinct())
    return left.withColumn("_v", ends[0]).join(named.withColumnsRenamed({"vertex": "_v", "component": "region"}), "_v").drop("_v")


def _rounds(left: DataFrame, keys: list[str], one_task: int) -> DataFrame:
    """Matches by rounds of joins, until no more candidates are left than one task loops over."""
    won = None
    first = F.min(F.struct("turn", "tie", "score", "cluster_id", "sign_id"))
    while (n := left.count()) > one_task:
        by_pred = left.groupBy(*keys, "cluster_id").agg(first.alias("f")).select(*keys, "f.*")
        by_truth = left.groupBy(*keys, "sign_id").agg(first.alias("f")).select(*keys, "f.*")
        sure = cut(left.join(by_pred.intersect(by_truth).select(*keys, "cluster_id", "sign_id"), [*keys, "cluster_id", "sign_id"], "left_semi").select(*left.columns))
        won = sure if won is None else won.unionByName(sure)
        left = cut(left.join(sure.select(*keys, "cluster_id"), [*keys, "cluster_id"], "left_anti").join(sure.select(*keys, "sign_id"), [*keys, "sign_id"], "left_anti").select(*left.columns))
    if n:
        last = left.coalesce(1).mapInArrow(_loop(keys), left.schema)
        won = last if won is None else won.unionByName(last)
    return left if won is None else won


def measures() -> list[Column]:
    """Of matches and unmatched truths (rows with tp, fp or fn of 1): counts, accuracy and errors."""
    tp, fp, fn = F.sum("tp"), F.sum("fp"), F.sum("fn")
    p, r = tp / F.nullif(tp + fp, F.lit(0)), tp / F.nullif(tp + fn, F.lit(0))
    return [
        tp.alias("tp"),
        fp.alias("fp"),
        fn.alias("fn"),
        p.alias("precision"),
        r.alias("recall"),
        (2 * p * r / F.nullif(p + r, F.lit(0.0))).alias("f1"),
        F.avg("d_ang").alias("mae_ang"),
        F.sqrt(F.avg(F.col("d_ang") * F.col("d_ang"))).alias("rmse_ang"),
        F.avg("d_loc_m").alias("mae_loc_m"),
        F.sqrt(F.avg(F.col("d_loc_m") * F.col("d_loc_m"))).alias("rmse_loc_m"),
    ]


def outcomes(matches: DataFrame, truth: DataFrame, *, truth_scope: str = "all", pred: DataFrame | None = None, max_dist: float = MAX_DIST, keys: list[str] | None = None, runs: DataFrame | None = None) -> DataFrame:
    """Rows (keys, sign_type, tp, fp, fn, d_ang, d_loc_m). `truth_scope`: "all" truths can be missed, or only
    "detectable" ones, that lie within reach of a prediction. `runs` has all values of `keys`; else those with a prediction
    count."""
    keys = keys or []
    found = matches.select(*keys, "sign_type", F.col("sign_id").isNotNull().cast("long").alias("tp"), F.col("sign_id").isNull().cast("long").alias("fp"), F.lit(0).cast("long").alias("fn"), "d_ang", "d_loc_m")
    t = truth.select("sign_id", "sign_type")
    if truth_scope == "detectable":
        t = candidates(pred, truth, max_dist, keys=keys).select(*keys, "sign_id", "sign_type").distinct()
    elif keys:
        t = _each(matches.select(*keys).distinct() if runs is None else runs, t)
    hit = matches.where("sign_id is not null").select(*keys, "sign_id")
    missed = t.join(hit, [*keys, "sign_id"], "left_anti").select(*keys, "sign_type", F.lit(0).cast("long").alias("tp"), F.lit(0).cast("long").alias("fp"), F.lit(1).cast("long").alias("fn"), F.lit(None).cast("double").alias("d_ang"), F.lit(None).cast("double").alias("d_loc_m"))
    return found.unionByName(missed)


def _each(runs: DataFrame, truth: DataFrame) -> DataFrame:
    """The truths once for each run; runs are few (trial or trip numbers) and their rows broadcast."""
    packed = runs.agg(F.collect_list(F.struct(*runs.columns)).alias("_runs"), F.lit(1).alias("_one"))
    met = truth.withColumn("_one", F.lit(1)).join(F.broadcast(packed), "_one").select(*truth.columns, F.explode("_runs").alias("_run"))
    return met.select(*[F.col("_run")[n].alias(n) for n in runs.columns], *truth.columns)


def score(pred: DataFrame, truth: DataFrame, *, max_dist: float = MAX_DIST, order: str = "cluster_id", truth_scope: str = "all", by: str | None = None, keys: list[str] | None = None, runs: DataFrame | None = None) -> DataFrame:
    """Counts, precision, recall, F1 and errors: pooled, or by="sign_type" for each type and pooled (type null).

    With `runs` (all values of `keys`, few) a run without predictions has its row, too.
    """
    rows = outcomes(match(pred, truth, max_dist, order=order, keys=keys), truth, truth_scope=truth_scope, pred=pred, max_dist=max_dist, keys=keys, runs=runs)
    if by:
        return (rows.groupingSets([[*keys, by], keys], *keys, by) if keys else rows.rollup(by)).agg(*measures())
    out = rows.groupBy(*(keys or [])).agg(*measures())
    return out if runs is None else runs.join(out, keys, "left")


def outliers(matches: DataFrame, *, over: float = 30.0, keys: list[str] | None = None) -> DataFrame:
    """(keys, matched, outliers, share, mae_ang, median): matched pairs whose angle is off by more than `over` degrees."""
    m = matches.where("sign_id is not null").groupBy(*(keys or []))
    return m.agg(F.count("*").alias("matched"), F.count_if(F.col("d_ang") > over).alias("outliers"), F.avg((F.col("d_ang") > over).cast("double")).alias("share"), F.avg("d_ang").alias("mae_ang"), F.percentile("d_ang", 0.5).alias("median"))


def angle_percentiles(matches: DataFrame, percents: list[int], *, exact: bool = True, keys: list[str] | None = None) -> DataFrame:
    """(keys, percent, d_ang) over matched pairs; exact=False sketches them, for many."""
    keys = keys or []
    m = matches.where("sign_id is not null").groupBy(*keys)
    shares = [p / 100 for p in percents]
    q = F.percentile("d_ang", shares) if exact else F.percentile_approx("d_ang", shares, 10000)
    packed = m.agg(q.alias("q"))
    return packed.select(*keys, F.posexplode("q").alias("i", "d_ang")).select(*keys, F.get(F.array(*map(F.lit, percents)), F.col("i")).cast("long").alias("percent"), "d_ang")


def leaderboard(scores: DataFrame) -> DataFrame:
    """Approaches from the best F1; ties share a rank. A row for each approach."""
    from pyspark.sql import Window

    return scores.withColumn("rank", F.rank().over(Window.orderBy(F.desc(F.round("f1", 6)))))


def agreement(a: DataFrame, b: DataFrame, left: str = "cluster_id", right: str = "cluster_id") -> DataFrame:
    """Rand and adjusted Rand index of two clusterings of the same ids; rows that either calls noise are left out.

    Pairs are counted from the sizes of the clusters and of their overlaps, never listed.
    """
    both = a.where(F.col(left).isNotNull()).select("id", F.col(left).alias("_a")).join(b.where(F.col(right).isNotNull()).select("id", F.col(right).alias("_b")), "id")
    cells = cut(both.groupBy("_a", "_b").agg(F.count("*").alias("n")))
    pairs = lambda n: (n * (n - 1) / 2).cast("double")
    cell = cells.agg(F.sum(pairs(F.col("n"))).alias("s"), F.sum("n").alias("n")).first()
    side = [cells.groupBy(c).agg(F.sum("n").alias("n")).agg(F.sum(pairs(F.col("n")))).first()[0] for c in ("_a", "_b")]
    n = cell["n"] or 0
    total, s, sa, sb = n * (n - 1) / 2, cell["s"] or 0.0, side[0] or 0.0, side[1] or 0.0
    expected = sa * sb / total if total else 0.0
    ari = (s - expected) / ((sa + sb) / 2 - expected) if total and (sa + sb) / 2 != expected else 1.0
    rand = (total + 2 * s - sa - sb) / total if total else 1.0
    return a.sparkSession.createDataFrame([(int(n), float(rand), float(ari))], "n long, rand double, adjusted_rand double")
