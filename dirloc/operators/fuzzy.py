"""Directional fuzzy c-means within groups.

Membership of a direction in centre j is one over the sum over k of (gap to j / gap to k) to the power 2 / (m - 1);
a centre moves by the mean of the signed gaps, weighted by memberships to the power m; it ends when the objective, the
sum of memberships to the power m times square gaps, changes by less than `min_impr`, or after `max_iter` rounds.
Gaps wrap at north. A direction belongs to its greatest membership, ties to the lower centre. Gaps are in radians by
default; the centres start evenly spaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.operators.arcs import centi


def _wrap(d: np.ndarray) -> np.ndarray:
    return (d + np.pi) % (2 * np.pi) - np.pi


def fit(directions: np.ndarray, weights: np.ndarray, *, c: int, m: float, max_iter: int, min_impr: float, unit: str = "rad", init: str = "even", seed: int = 0) -> np.ndarray:
    """The centre, from 0, of each direction (degrees)."""
    theta = np.radians(directions.astype(float))
    w = weights.astype(float)
    if init == "quantile":
        order = np.argsort(theta, kind="stable")
        share = np.cumsum(w[order]) / w.sum()
        mu = theta[order][np.searchsorted(share, (np.arange(c) + 0.5) / c)]
    elif init == "seeded":
        mu = np.random.default_rng(seed).uniform(0, 2 * np.pi, c)
    else:
        mu = (np.arange(c) + 0.5) * 2 * np.pi / c
    scale = 1.0 if unit == "rad" else (180 / np.pi) ** 2
    last = None
    u = np.full((len(theta), c), 1 / c)
    for _ in range(max_iter):
        delta = _wrap(theta[:, None] - mu)
        u = membership(np.abs(delta), m)
        um = u**m * w[:, None]
        objective = float((um * delta**2).sum() * scale)
        total = um.sum(0)
        mu = _wrap(mu + np.where(total > 0, (um * delta).sum(0) / np.where(total > 0, total, 1), 0)) % (2 * np.pi)
        if last is not None and abs(last - objective) < min_impr:
            break
        last = objective
    return u.argmax(1)


def fit_many(directions: np.ndarray, group: np.ndarray, *, c: int, m: float, max_iter: int, min_impr: float, weights: np.ndarray | None = None) -> np.ndarray:
    """As fit() for each group (numbered from 0) by itself, with even centres and, if none are given, weights of 1, all
    groups at once."""
    theta = np.radians(directions.astype(float))
    weight = np.ones(len(theta)) if weights is None else weights.astype(float)
    n = int(group.max()) + 1
    mu = np.tile((np.arange(c) + 0.5) * 2 * np.pi / c, (n, 1))
    last, out = np.full(n, np.nan), np.zeros(len(theta), int)
    at = np.arange(len(theta))
    for _ in range(max_iter):
        g = group[at]
        delta = _wrap(theta[at][:, None] - mu[g])
        u = membership(np.abs(delta), m)
        out[at] = u.argmax(1)
        um = u**m * weight[at][:, None]
        objective = np.bincount(g, (um * delta**2).sum(1), n)
        for j in range(c):
            total = np.bincount(g, um[:, j], n)
            step = np.bincount(g, um[:, j] * delta[:, j], n)
            mu[:, j] = _wrap(mu[:, j] + np.where(total > 0, step / np.where(total > 0, total, 1), 0)) % (2 * np.pi)
        at = at[~(np.abs(last - objective) < min_impr)[g]]
        last = objective
        if not len(at):
            break
    return out


def membership(gap: np.ndarray, m: float) -> np.ndarray:
    """Of each direction in each centre; a direction on a centre belongs to it alone, or evenly to all it is on."""
    on = gap < 1e-12
    inverse = np.where(on, 0, 1 / np.where(on, 1, gap) ** (2 / (m - 1)))
    hit = on.any(1)
    inverse[hit] = on[hit]
    return inverse / inverse.sum(1, keepdims=True)


def groups(df: DataFrame, keys: list[str], dir: str = "dir", *, c: int, m: float, max_iter: int, min_impr: float, id: str = "id", unit: str = "rad", init: str = "even", carry: list[str] | None = None) -> DataFrame:
    """(id, keys, carry, group_id) with the least id of the rows that belong to a centre. A group's directions are counted
    first, so what reaches Python is at most 36,000 numbers for each group."""
    more = [c for c in carry or [] if c not in (*keys, id)]
    rows = df.select(*keys, id, *[F.col(c).alias(f"_more_{c}") for c in more], centi(F.col(dir)).alias("d"))
    bins = rows.groupBy(*keys, "d").agg(F.count("*").alias("w"), F.min(id).alias("low"))
    packed = bins.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("d", "w", "low"))).alias("bins"))
    schema = ", ".join(f"{k} {t}" for k, t in packed.select(*keys).dtypes) + ", d long, group_id long"

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for key, held in zip(batch[keys].itertuples(index=False), batch["bins"], strict=True):
                d, w, low = (np.array([b[k] for b in held]) for k in ("d", "w", "low"))
                g = fit(d / 100, w, c=c, m=m, max_iter=max_iter, min_impr=min_impr, unit=unit, init=init)
                names = {j: int(low[g == j].min()) for j in np.unique(g)}
                out += [(*key, int(x), names[j]) for x, j in zip(d, g, strict=True)]
            yield pd.DataFrame(out, columns=[*keys, "d", "group_id"])

    told = packed.mapInPandas(run, schema).select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("d").alias("_d"), "group_id")
    return rows.join(told, [F.col(k).eqNullSafe(F.col(f"_{k}")) for k in keys] + [F.col("d") == F.col("_d")]).select(id, *keys, *[F.col(f"_more_{c}").alias(c) for c in more], "group_id")
