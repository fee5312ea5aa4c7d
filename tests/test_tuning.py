"""The search of every approach, to the end of its patience, and its score on the test part."""

import numpy as np
import pytest

from dirloc import queries
from dirloc.operators import approaches, fuzzy, local, tune
from dirloc.plans.lineage import cut
from dirloc.sources import fixtures


def test_every_approach_is_tuned_and_tested(spark, sf):
    got = queries.tuned(spark, sf, patience=20).collect()
    assert {r.approach for r in got} == set(approaches.NAMES)
    for name in approaches.NAMES:
        h = sorted((r for r in got if r.approach == name), key=lambda r: r.trial)
        best = [r for r in h if r.best]
        assert len(best) == 1 and best[0].test_f1 is not None and all(r.test_f1 is None for r in h if not r.best)
        assert len(h) - 1 - best[0].trial >= 20  # the search ended by patience
        assert max(r.validation_f1 for r in h) > min(r.validation_f1 for r in h)


@pytest.mark.parametrize("name", approaches.NAMES)
def test_a_trial_is_what_the_operators_give(spark, sf, name):
    """Region by region in memory, against the whole parts through the DataFrame operators."""
    from dirloc.operators import evaluate, summarize

    d, t = queries.det(spark, sf, "rough"), cut(fixtures.truths(spark, sf, "rough"))
    s = cut(tune.split_of(d, t))
    trials = [approaches.PUBLISHED[name], *(p | {"min_pts": 2} for p in tune.random(tune.space(name), 2, seed=5))]
    got = {(r.trial, r.split): (r.tp, r.fp, r.fn) for r in tune.evaluate_batch(tune.pack(d, t, s), name, [{k: v for k, v in p.items() if k != "min_pts"} for p in trials]).collect()}
    for i, p in enumerate(trials):
        dd, tt = map(cut, tune.part(d, t, s, "train"))
        want = evaluate.score(summarize.predict(cut(approaches.run(name, dd, **p)), dd), tt).first()
        assert got[i, "train"] == (want.tp, want.fp, want.fn)


def test_pairs_of_regions(monkeypatch):
    """Listed block by block, as from the whole matrix of each region."""
    monkeypatch.setattr(local.Regions, "ROWS", 7)
    rng = np.random.default_rng(1)
    parts = [(np.arange(n), rng.uniform(0, 90_000, (n, 2)), rng.uniform(0, 360, n), np.zeros((0, 4)), 0) for n in (60, 0, 25)]
    r, want, at = local.Regions(parts), [], 0
    for _, xy, *_ in parts:
        i, j = np.nonzero(np.triu(((xy[:, None] - xy[None]) ** 2).sum(2) <= 25_000**2, 1))
        want += [[a + at, b + at] for a, b in zip(i.tolist(), j.tolist(), strict=True)]
        at += len(xy)
    assert sorted(map(sorted, zip(r.a.tolist(), r.b.tolist(), strict=True))) == sorted(want)


def test_many_fits_are_single_fits():
    rng = np.random.default_rng(3)
    d, g = rng.uniform(0, 360, 400).round(2), np.sort(rng.integers(0, 40, 400))
    g = np.unique(g, return_inverse=True)[1]
    for c, m, impr in ((2, 8.3, 0.482), (3, 2.0, 1e-3), (1, 1.5, 0.1)):
        got = fuzzy.fit_many(d, g, c=c, m=m, max_iter=50, min_impr=impr)
        assert all(np.array_equal(got[g == k], fuzzy.fit(d[g == k], np.ones((g == k).sum()), c=c, m=m, max_iter=50, min_impr=impr)) for k in range(g.max() + 1))


def test_a_spanning_forest_clusters_as_all_pairs_do():
    """At every reach, ties and copies included, with many fewer pairs."""
    rng = np.random.default_rng(4)
    parts = [(np.arange(n) + 1000 * k, rng.integers(0, 40, (n, 2)) * 1000.0, rng.integers(0, 360, n).astype(float), np.zeros((0, 4)), 0) for k, n in enumerate((150, 0, 1, 60))]
    whole, few = local.Regions(parts), local.Regions(parts).span()
    assert len(few.tree) < len(few.ids) < len(few.a) / 10
    for eps in (0.5, 1.0, 1.5, 2.0, 3.0, 7.5, 25.0):
        for name, more in (("place_only", {}), ("place_then_circular", {"max_angle": 20.0})):
            assert np.array_equal(whole.cluster(name, eps=eps, **more), few.cluster(name, eps=eps, **more))


def test_searches_side_by_side_are_single_searches():
    """Each with its own history and end, in as many rounds as the longest takes alone."""
    def f1(name):
        peak = {"place_only": 4.0, "joint_chord": 11.0}[name]
        return lambda trials: [(1 / (1 + abs(p["eps"] - peak)), 1 / (1 + abs(p["eps"] - peak - 0.1))) for p in trials]

    names, rounds = ["place_only", "joint_chord"], []

    def evaluate(asked):
        rounds.append(set(asked))
        return {name: f1(name)(trials) for name, trials in asked.items()}

    alone = {n: tune.tpe(f1(n), tune.space(n), max_trials=None, patience=40, batch=8) for n in names}
    both = tune.side_by_side(evaluate, {n: tune.steps(tune.space(n), max_trials=None, patience=40, batch=8) for n in names})
    assert both == alone
    assert len(rounds) == max(len(h) for h in alone.values()) // 8
