"""Search for parameters: a tree-structured Parzen estimator, with random and grid search beside it.

A batch of trials is one job over the regions of the training and validation parts, which are packed once: a task
clusters its regions under each trial's parameters and counts hits and misses; the driver keeps the history and proposes
the next batch. Regions lie apart by more than any reach that is tried, so nothing is lost between them.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Generator, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.operators import local
from dirloc.operators import split as splitting
from dirloc.plans.lineage import cut

#: Trials of a job.
BATCH = 64
#: For more trials than this a task keeps only the pairs that join parts; where reach goes by place alone.
SPAN = 4
#: name: (low, high) of real, or (low, high, int) of whole parameters.
_EPS, _ANGLE = (1.0, 25.0), (2.0, 120.0)
SPACES: dict[str, dict[str, tuple]] = {
    "place_only": {"eps": _EPS},
    "place_then_linear": {"eps": _EPS, "max_angle": _ANGLE},
    "place_then_circular": {"eps": _EPS, "max_angle": _ANGLE},
    "place_then_fuzzy": {"eps": _EPS, "c": (1, 4, int), "m": (1.1, 10.0), "max_iter": (10, 200, int), "min_impr": (1e-4, 1.0)},
    "joint_chord": {"eps": _EPS, "max_angle": _ANGLE},
}


def space(name: str) -> dict[str, tuple]:
    return SPACES[name]


def split_of(det: DataFrame, truth: DataFrame) -> DataFrame:
    """The parts that trials use: regions further apart than any reach that is tried."""
    return splitting.by_separation(det, truth)


def part(det: DataFrame, truth: DataFrame, splits: DataFrame, split: str) -> tuple[DataFrame, DataFrame]:
    """The detections and the truths of one part of split.by_separation()."""
    s = splits.where(F.col("split") == split)
    return det.join(s.where("not is_truth").select("id"), "id", "left_semi"), truth.join(s.where("is_truth").select(F.col("id").alias("sign_id")), "sign_id", "left_semi")


def pack(det: DataFrame, truth: DataFrame, splits: DataFrame) -> DataFrame:
    """(split, sign_type, component, rows) of the regions of split.by_separation(), one row for each.

    A region is what lies within the separation of each other, so no trial's clusters or matches leave it; trials run
    region by region. Computed once for all trials.
    """
    place = [F.col(c).cast("double").alias(c) for c in ("x_mm", "y_mm", "dir")]
    rows = det.select("id", F.lit(False).alias("is_truth"), *place).unionByName(truth.select(F.col("sign_id").alias("id"), F.lit(True).alias("is_truth"), *place))
    met = rows.join(splits, ["id", "is_truth"])
    columns = F.sort_array(F.collect_list(F.struct("is_truth", "id", "x_mm", "y_mm", "dir")))
    packed = met.groupBy("split", "sign_type", "component").agg(columns.alias("r"))
    return cut(packed.select("split", "sign_type", "component", *[F.col("r")[c].alias(c) for c in ("is_truth", "id", "x_mm", "y_mm", "dir")]))


def evaluate_batch(packed: DataFrame, name: str, trials: list[dict], *, max_dist: float = 15.0, splits: list[str] | None = None) -> DataFrame:
    """(trial, split, tp, fp, fn, precision, recall, f1) of each trial on each part of a table made by pack()."""
    return evaluate_mixed(packed, [(name, trial) for trial in trials], max_dist=max_dist, splits=splits)


def evaluate_mixed(packed: DataFrame, trials: list[tuple[str, dict]], *, max_dist: float = 15.0, splits: list[str] | None = None) -> DataFrame:
    """As evaluate_batch(), of trials of several approaches; a task lists its pairs once for all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        regions, names = [], []
        for batch in batches:
            columns = [batch.column(k) for k in range(1, 6)]
            for i, split in enumerate(batch.column(0).to_pylist()):
                is_truth, ids, x, y, d = (c[i].values.to_numpy(zero_copy_only=False) for c in columns)
                if split not in names:
                    names.append(split)
                regions.append((ids[~is_truth], np.column_stack([x, y])[~is_truth], d[~is_truth], np.column_stack([ids, x, y, d])[is_truth], names.index(split)))
        if regions:
            held = local.Regions(regions)
            if sum(name != "joint_chord" for name, _ in trials) > SPAN:
                held.span()
            for k, (name, trial) in enumerate(trials):
                tp, fp, fn = held.trial(name, max_dist, **trial).T
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(names), k)), pa.array(names), *map(pa.array, (tp, fp, fn))], names=["trial", "split", "tp", "fp", "fn"])

    rows = packed.where(F.col("split").isin(splits)) if splits else packed
    counts = rows.select("split", "is_truth", "id", "x_mm", "y_mm", "dir").mapInArrow(run, "trial long, split string, tp long, fp long, fn long").groupBy("trial", "split").agg(*[F.sum(c).alias(c) for c in ("tp", "fp", "fn")])
    p, r = F.col("tp") / F.nullif(F.col("tp") + F.col("fp"), F.lit(0)), F.col("tp") / F.nullif(F.col("tp") + F.col("fn"), F.lit(0))
    return counts.withColumn("precision", p).withColumn("recall", r).withColumn("f1", F.coalesce(2 * F.col("precision") * F.col("recall") / F.nullif(F.col("precision") + F.col("recall"), F.lit(0.0)), F.lit(0.0)))


def _draw(bounds: dict[str, tuple], rng: np.random.Generator) -> dict:
    return {k: int(rng.integers(b[0], b[1] + 1)) if len(b) == 3 else float(rng.uniform(*b)) for k, b in bounds.items()}


def _parzen(values: np.ndarray, low: float, high: float, at: np.ndarray) -> np.ndarray:
    """Log density of a mixture of normals at the values and one uniform."""
    width = max((high - low) / max(2.0, len(values) ** 0.5 * 2), 1e-9)
    z = (at[:, None] - values) / width
    kernels = np.exp(-0.5 * z * z).sum(1) / (width * math.sqrt(2 * math.pi))
    return np.log((kernels + 1 / (high - low)) / (len(values) + 1))


def propose(history: list[tuple[dict, float]], bounds: dict[str, tuple], rng: np.random.Generator, *, draws: int = 48, good: float = 0.2, start: int = 16) -> dict:
    """The draw that is likeliest under the good trials against the others, one parameter at a time."""
    if len(history) < start:
        return _draw(bounds, rng)
    ranked = sorted(history, key=lambda h: -h[1])
    n = max(2, round(good * len(ranked)))
    out = {}
    for k, b in bounds.items():
        best, rest = (np.array([h[0][k] for h in part], float) for part in (ranked[:n], ranked[n:]))
        width = (b[1] - b[0]) / max(2.0, len(best) ** 0.5 * 2)
        at = np.clip(rng.choice(best, draws) + rng.normal(0, width, draws), b[0], b[1])
        if len(b) == 3:
            at = np.round(at)
        x = at[int((_parzen(best, b[0], b[1], at) - _parzen(rest, b[0], b[1], at)).argmax())]
        out[k] = int(x) if len(b) == 3 else float(x)
    return out


#: Takes trials in turns: gives a batch, gets their (training F1, validation F1), and returns the history.
Steps = Generator[list[dict], list[tuple[float, float]], list[dict]]


def tpe(evaluate: Callable[[list[dict]], list[tuple[float, float]]], bounds: dict[str, tuple], *, max_trials: int | None, patience: int = 1000, batch: int = BATCH, seed: int = 0) -> list[dict]:
    """History rows (trial, params, train_f1, validation_f1), the best by validation marked.

    `evaluate` gives (training F1, validation F1) of a batch. Proposals follow training; the search ends after
    `patience` trials without a gain in validation, or at `max_trials` if that is given. A batch of 1 is the sequential
    method; a larger one proposes all its trials from the same history.
    """
    return side_by_side(lambda asked: {k: evaluate(trials) for k, trials in asked.items()}, {"": steps(bounds, max_trials=max_trials, patience=patience, batch=batch, seed=seed)})[""]


def side_by_side(evaluate: Callable[[dict[str, list[dict]]], dict[str, list[tuple[float, float]]]], searches: dict[str, Steps]) -> dict[str, list[dict]]:
    """The histories of several searches, none of which bears on another; `evaluate` gets a batch of each that goes on."""
    asked, out = {}, {}

    def turn(k: str, got: list[tuple[float, float]] | None) -> None:
        try:
            asked[k] = searches[k].send(got)
        except StopIteration as e:
            out[k] = e.value

    for k in searches:
        turn(k, None)
    while asked:
        told = evaluate(asked)
        asked = {}
        for k, got in told.items():
            turn(k, got)
    return out


def steps(bounds: dict[str, tuple], *, max_trials: int | None, patience: int = 1000, batch: int = BATCH, seed: int = 0) -> Steps:
    """The steps of tpe()."""
    rng = np.random.default_rng(seed)
    history: list[dict] = []
    best, since = -1.0, 0
    most = math.inf if max_trials is None else max_trials
    while len(history) < most and since < patience:
        known = [(h["params"], h["train_f1"]) for h in history]
        trials = [propose(known, bounds, rng) for _ in range(int(min(batch, most - len(history))))]
        for p, (train, validation) in zip(trials, (yield trials), strict=True):
            history.append({"trial": len(history), "params": p, "train_f1": train, "validation_f1": validation})
            since = 0 if validation > best else since + 1
            best = max(best, validation)
    top = max(range(len(history)), key=lambda i: (history[i]["validation_f1"], -i), default=None)
    return [h | {"best": i == top} for i, h in enumerate(history)]


def random(bounds: dict[str, tuple], n: int, seed: int = 0) -> list[dict]:
    rng = np.random.default_rng(seed)
    return [_draw(bounds, rng) for _ in range(n)]


def grid(bounds: dict[str, tuple], steps: int) -> list[dict]:
    out: list[dict] = [{}]
    for k, b in bounds.items():
        values = sorted({int(round(v)) for v in np.linspace(b[0], b[1], steps)}) if len(b) == 3 else np.linspace(b[0], b[1], steps).tolist()
        out = [o | {k: v} for o in out for v in values]
    return out


def search(packed: DataFrame, name: str, *, max_trials: int | None = None, patience: int = 1000, batch: int = BATCH, seed: int = 0) -> list[dict]:
    """tpe() on the training and validation parts of a table made by pack()."""
    return searches(packed, [name], max_trials=max_trials, patience=patience, batch=batch, seed=seed)[name]


def searches(packed: DataFrame, names: list[str], *, max_trials: int | None = None, patience: int = 1000, batch: int = BATCH, seed: int = 0) -> dict[str, list[dict]]:
    """search() of each approach, side by side: a job tries a batch of each that goes on."""
    parts = ["train", "validation"]
    rows = cut(packed.where(F.col("split").isin(parts)).repartition(packed.sparkSession.sparkContext.defaultParallelism))

    def evaluate(asked: dict[str, list[dict]]) -> dict[str, list[tuple[float, float]]]:
        trials = [(name, trial) for name, own in asked.items() for trial in own]
        got = {(r["trial"], r["split"]): r["f1"] for r in evaluate_mixed(rows, trials).collect()}
        scores = iter([tuple(got.get((i, p), 0.0) for p in parts) for i in range(len(trials))])
        return {name: [next(scores) for _ in own] for name, own in asked.items()}

    return side_by_side(evaluate, {name: steps(space(name), max_trials=max_trials, patience=patience, batch=batch, seed=seed) for name in names})


def report(packed: DataFrame, name: str, params: dict) -> float | None:
    """F1 of tuned parameters on the test part, which no trial saw."""
    row = evaluate_batch(packed, name, [params], splits=["test"]).first()
    return row["f1"] if row else None
