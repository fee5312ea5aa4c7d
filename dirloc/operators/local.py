"""The five approaches on one type's detections in memory, in numpy; for trials on a small training part.

Written apart from the DataFrame operators, pair by pair, and so their reference in tests as well.
"""

from __future__ import annotations

import copy
from collections.abc import Iterator

import numpy as np

from dirloc.functions import angles
from dirloc.operators import components, fuzzy


def circ(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return 180 - np.abs(180 - np.abs(a - b) % 360)


def _labels(near: np.ndarray, ids: np.ndarray, min_pts: int) -> np.ndarray:
    """Cluster names by a matrix of who is near whom (each near itself); -1 is noise."""
    core = near.sum(1) >= min_pts
    out = np.full(len(ids), -1, np.int64)
    left = set(np.flatnonzero(core).tolist())
    while left:
        queue, seen = [left.pop()], []
        while queue:
            i = queue.pop()
            seen.append(i)
            new = [j for j in np.flatnonzero(near[i] & core).tolist() if j in left]
            left.difference_update(new)
            queue += new
        out[seen] = ids[seen].min()
    for i in np.flatnonzero(~core):
        c = out[near[i] & core]
        if len(c):
            out[i] = c.min()
    return out


def cluster(name: str, ids: np.ndarray, xy: np.ndarray, dir: np.ndarray, *, eps: float, min_pts: int = 2, max_angle: float | None = None, order: str = "place_first", scale: float | None = None, **fcm) -> np.ndarray:
    """A cluster name for each detection; reach in metres, places in millimetres."""
    if not len(ids):
        return np.zeros(0, np.int64)
    d2 = ((xy[:, None].astype(float) - xy[None]) ** 2).sum(2)
    if name == "joint_chord":
        s = 1000 * (angles.balance(eps, max_angle) if scale is None else scale)
        return _labels(d2 + (s * 2 * np.sin(np.radians(circ(dir[:, None], dir[None])) / 2)) ** 2 <= (eps * 1000) ** 2, ids, min_pts)
    close = d2 <= (eps * 1000) ** 2
    if name == "place_only":
        return _labels(close, ids, min_pts)
    gap = circ(dir[:, None], dir[None]) if name != "place_then_linear" else np.abs(dir[:, None] - dir[None])
    first, second = (gap <= max_angle, close) if order == "angle_first" else (close, None if name == "place_then_fuzzy" else gap <= max_angle)
    out = np.full(len(ids), -1, np.int64)
    spots = _labels(first, ids, min_pts)
    for spot in np.unique(spots[spots >= 0]):
        at = np.flatnonzero(spots == spot)
        if name == "place_then_fuzzy":
            g = fuzzy.fit(dir[at], np.ones(len(at)), **fcm)
            for k in np.unique(g):
                out[at[g == k]] = ids[at[g == k]].min()
        else:
            out[at] = _labels(second[np.ix_(at, at)], ids[at], min_pts)
    return out


def predict(labels: np.ndarray, xy: np.ndarray, dir: np.ndarray, n_sectors: int = angles.SECTORS) -> list[tuple[int, float, float, float]]:
    """(cluster, x, y, direction) in the order of names."""
    w = 360 / n_sectors
    out = []
    for c in np.unique(labels[labels >= 0]):
        at = labels == c
        counts = np.bincount((((dir[at] + w / 2) % 360) // w).astype(int), minlength=n_sectors)
        out.append((int(c), *xy[at].mean(0), float(counts.argmax() * w)))
    return out


def match(pred: list[tuple[int, float, float, float]], truth: np.ndarray, max_dist: float) -> list[tuple[int, int, float, float]]:
    """(cluster, row of `truth`, angle, metres) by one loop over the predictions; truth rows are id, x, y, direction."""
    free = np.ones(len(truth), bool)
    out = []
    for c, x, y, d in pred:
        m = np.hypot(truth[:, 1] - x, truth[:, 2] - y) / 1000
        ang = circ(truth[:, 3], np.float64(d))
        s = np.where(free & (m <= max_dist), ang / 180 + m / max_dist, np.inf)
        if len(s) and np.isfinite(s.min()):
            at = np.flatnonzero(s == s.min())
            k = int(at[truth[at, 0].argmin()])
            free[k] = False
            out.append((c, k, float(ang[k]), float(m[k])))
    return out


def near_pairs(of: np.ndarray, xy: np.ndarray, reach: float, rows: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Both ends and the square distance of pairs of one region (`of`) within `reach`, found along one axis, so many rows
    at a time."""
    out: list[list[np.ndarray]] = [[np.zeros(0, int)], [np.zeros(0, int)], [np.zeros(0)]]
    if len(of):
        order = np.lexsort((xy[:, 0], of))
        x = xy[order, 0] - xy[:, 0].min()
        x += of[order] * (x.max() + reach + 2)
        end = np.searchsorted(x, x + reach + 1, "right")
        for start in range(0, len(x), rows):
            i = np.arange(start, min(start + rows, len(x)))
            n = end[i] - i - 1
            i = np.repeat(i, n)
            j = np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n) + i + 1
            i, j = order[i], order[j]
            square = ((xy[i] - xy[j]) ** 2).sum(1)
            near = square <= reach**2
            for o, v in zip(out, (i, j, square), strict=True):
                o.append(v[near])
    return tuple(np.concatenate(o) for o in out)


#: So often the first of all are matched at once; what is left then is looped over.
PASSES = 20


def take_turns(pred: np.ndarray, truth: np.ndarray) -> np.ndarray:
    """Of candidates in their order, those that are matches: an end's first candidate whose other end is free, too.

    Ends are numbers from 0. Those that come first for both their ends are committed at once, again and again.
    """

    def first(at: np.ndarray, of: np.ndarray) -> np.ndarray:
        """For each of `at`, which rise, whether no earlier one has its number in `of`."""
        least = np.empty(of.max() + 1, np.int64)
        least[of[at][::-1]] = at[::-1]  # of equals the last written stays
        return least[of[at]] == at

    left, won = np.arange(len(pred)), [np.zeros(0, int)]
    if not len(left):
        return left
    used, taken = np.zeros(pred.max() + 1, bool), np.zeros(truth.max() + 1, bool)
    for _ in range(PASSES):
        sure = left[first(left, pred) & first(left, truth)]
        won.append(sure)
        used[pred[sure]] = taken[truth[sure]] = True
        left = left[~(used[pred[left]] | taken[truth[left]])]
        if not len(left):
            break
    for i in left.tolist():
        if not used[pred[i]] and not taken[truth[i]]:
            used[pred[i]] = taken[truth[i]] = True
            won.append(np.array([i]))
    return np.sort(np.concatenate(won))


class Regions:
    """Detections and truths of regions that lie apart, end to end, for many trials at once over all of them.

    Pairs that any trial's reach can hold are listed once; a region is (ids, places, directions, truths, part), a truth
    being a row of id, x, y and direction.
    """

    #: Metres up to which pairs are listed; rows whose distances are taken at a time.
    REACH, ROWS = 25.0, 2048

    def __init__(self, regions: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, int]], *, reach: float | None = None):
        self.ids, self.xy, self.dir, self.truth = (np.concatenate([r[k] for r in regions]) for k in range(4))
        sizes, truths = (np.array([len(r[k]) for r in regions]) for k in (0, 3))
        self.of = np.repeat(np.arange(len(regions)), sizes)
        self.n_truths, self.first_truth = truths, np.cumsum(truths) - truths
        self.part = np.array([r[4] for r in regions])
        self.a, self.b, self.d2 = near_pairs(self.of, self.xy, (self.REACH if reach is None else reach) * 1000, self.ROWS)
        self.gap = circ(self.dir[self.a], self.dir[self.b])
        self.tree = None

    def span(self) -> Regions:
        """Self, with the pairs of a least spanning forest by place: the components within any reach are those of its
        pairs within that reach. For many trials."""
        order, label, out = np.argsort(self.d2, kind="stable"), np.arange(len(self.ids)), [np.zeros(0, int)]
        a, b, at = self.a[order], self.b[order], np.arange(len(order))
        while True:
            x, y = label[a[at]], label[b[at]]
            apart = x != y
            at, x, y = at[apart], x[apart], y[apart]
            if not len(at):
                break
            best = np.full((2, len(label)), len(order))
            for k, ends in enumerate((x, y)):
                best[k, ends[::-1]] = at[::-1]  # the least is written last and stays
            best = np.unique(best.min(0))
            best = best[best < len(order)]
            out.append(best)
            label = components.least_label(len(label), label[a[best]], label[b[best]])[label]
        self.tree = order[np.concatenate(out)]
        return self

    def keep(self, rows: np.ndarray) -> Regions:
        """With only those detections."""
        out = copy.copy(self)
        out.ids, out.xy, out.dir, out.of = self.ids[rows], self.xy[rows], self.dir[rows], self.of[rows]
        out.tree = None
        at, pairs = np.cumsum(rows) - 1, rows[self.a] & rows[self.b]
        out.a, out.b, out.d2, out.gap = at[self.a[pairs]], at[self.b[pairs]], self.d2[pairs], self.gap[pairs]
        return out

    def _parts(self, near: np.ndarray) -> np.ndarray:
        """A number for each detection's component; -1 for those near no other."""
        a, b = self.a[near], self.b[near]
        label = components.least_label(len(self.ids), a, b)
        alone = np.ones(len(self.ids), bool)
        alone[a] = alone[b] = False
        label[alone] = -1
        return label

    def _arcs(self, spot: np.ndarray, radius: float, circular: bool, *, centi: bool = False) -> np.ndarray:
        """Islands of directions within each spot; with `centi` in whole hundredths of a degree, as the operator counts."""
        dir, turn = (self._centi(), 36_000) if centi else (self.dir, 360)
        radius = round(radius * 100) if centi else radius
        at = np.flatnonzero(spot >= 0)
        at = at[np.lexsort((dir[at], spot[at]))]
        out = np.full(len(spot), -1)
        if not len(at):
            return out
        s, d = spot[at], dir[at]
        first = np.concatenate([[True], s[1:] != s[:-1]])
        island = np.cumsum(first | np.concatenate([[True], np.diff(d) > radius])) - 1
        if circular:
            begin = np.flatnonzero(first)
            end = np.append(begin[1:], len(s)) - 1
            round_ = d[begin] + turn - d[end] <= radius
            names = np.arange(island[-1] + 1)
            names[island[end[round_]]] = island[begin[round_]]
            island = names[island]
        out[at] = np.where(np.bincount(island)[island] >= 2, island, -1)
        return out

    def _centi(self) -> np.ndarray:
        return np.floor(self.dir * 100 + 0.5).astype(np.int64) % 36_000

    def cluster(self, name: str, *, eps: float, max_angle: float | None = None, centi: bool = False, **fcm) -> np.ndarray:
        """A number for each detection's cluster, -1 for noise; two sightings make a cluster. `centi`: as in _arcs()."""
        e2 = (eps * 1000) ** 2
        if name == "joint_chord":
            s = 1000 * angles.balance(eps, max_angle)
            return self._parts(self.d2 + (s * 2 * np.sin(np.radians(self.gap) / 2)) ** 2 <= e2)
        spot = self._parts(self.d2 <= e2 if self.tree is None else self.tree[self.d2[self.tree] <= e2])
        if name == "place_only":
            return spot
        if name != "place_then_fuzzy":
            return self._arcs(spot, max_angle, name == "place_then_circular", centi=centi)
        at = np.flatnonzero(spot >= 0)
        names, group = np.unique(spot[at], return_inverse=True)
        out = np.full(len(spot), -1)
        if len(at):  # as the operator does: different directions, counted, from the least
            bins, to, weights = np.unique(group * 36_000 + self._centi()[at], return_inverse=True, return_counts=True)
            out[at] = names[group] * fcm["c"] + fuzzy.fit_many(bins % 36_000 / 100, bins // 36_000, weights=weights, **fcm)[to]
        return out

    def predictions(self, label: np.ndarray) -> tuple[np.ndarray, ...]:
        """Least id, region, x, y and direction of each cluster."""
        kept = np.flatnonzero(label >= 0)
        _, at, n = np.unique(label[kept], return_inverse=True, return_counts=True)
        least, region = np.full(len(n), np.iinfo(np.int64).max), np.empty(len(n), int)
        np.minimum.at(least, at, self.ids[kept])
        region[at] = self.of[kept]
        x, y = (np.bincount(at, self.xy[kept, k], len(n)) / n for k in (0, 1))
        w = 360 / angles.SECTORS
        sector = np.bincount(at * angles.SECTORS + (((self.dir[kept] + w / 2) % 360) // w).astype(int), minlength=len(n) * angles.SECTORS)
        d = sector.reshape(-1, angles.SECTORS).argmax(1) * w
        return least, region, x, y, d

    def matches(self, least: np.ndarray, region: np.ndarray, x: np.ndarray, y: np.ndarray, d: np.ndarray, max_dist: float) -> tuple[np.ndarray, ...]:
        """Prediction, angle and metres of each match; predictions take turns by their least id."""
        many = self.n_truths[region]  # each prediction meets the truths of its region
        p = np.repeat(np.arange(len(least)), many)
        t = np.arange(len(p)) - np.repeat(np.cumsum(many) - many, many) + self.first_truth[region][p]
        square = (self.truth[t, 1] - x[p]) ** 2 + (self.truth[t, 2] - y[p]) ** 2
        near = square <= (max_dist * 1000) ** 2
        p, t, m = p[near], t[near], np.sqrt(square[near]) / 1000
        angle = circ(d[p], self.truth[t, 3])
        order = np.lexsort((self.truth[t, 0], angle / 180 + m / max_dist, least[p]))
        won = order[take_turns(p[order], t[order])]
        return p[won], angle[won], m[won]

    def trial(self, name: str, max_dist: float, **params) -> np.ndarray:
        """For each part: hits, extra predictions and missed truths."""
        found = self.predictions(self.cluster(name, **params))
        hit, _, _ = self.matches(*found, max_dist)
        n_parts = int(self.part.max()) + 1
        truths = np.bincount(self.part, self.n_truths, n_parts).astype(int)
        all_ = np.bincount(self.part[found[1]], minlength=n_parts)
        hits = np.bincount(self.part[found[1][hit]], minlength=n_parts)
        return np.column_stack([hits, all_ - hits, truths - hits])

    def _anew(self, r: np.ndarray, most: np.ndarray, name: str, **params) -> Iterator[tuple[np.ndarray, ...]]:
        """For every n, predictions of a clustering of the detections up to rank n; only of regions that have that many."""
        some = self
        for n in range(1, int(most.max(initial=0)) + 1):
            more = most[some.of] >= n
            if not more.all():
                some, r = some.keep(more), r[more]
            left = some.keep((r > 0) & (r <= n))
            yield left.predictions(left.cluster(name, **params))

    def _grown(self, label: np.ndarray, r: np.ndarray, most: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
        """For every n, predictions of the clusters by their detections up to rank n, if those are two or more; only of
        regions that have that many ranks.

        A detection is added to its cluster's sums once, at its rank, and not counted again for each larger n. A cluster
        keeps its name however few of its trips are left.
        """
        kept = np.flatnonzero(r > 0)
        kept = kept[np.argsort(r[kept], kind="stable")]
        names, c = np.unique(label[kept], return_inverse=True)
        least, region = np.full(len(names), np.iinfo(np.int64).max), np.empty(len(names), int)
        np.minimum.at(least, c, self.ids[kept])
        region[c] = self.of[kept]
        ranks = int(most.max(initial=0))
        start = np.searchsorted(r[kept], np.arange(1, ranks + 2)).tolist()
        w = 360 / angles.SECTORS
        facing = (((self.dir[kept] + w / 2) % 360) // w).astype(int)
        size, x, y, d = (np.zeros(len(names)) for _ in range(4))
        count = np.zeros((len(names), angles.SECTORS), np.int32)
        live = np.arange(len(names))
        for n in range(1, ranks + 1):
            added = slice(start[n - 1], start[n])
            grown, to = np.unique(c[added], return_inverse=True)
            size[grown] += np.bincount(to)
            x[grown] += np.bincount(to, self.xy[kept[added], 0])
            y[grown] += np.bincount(to, self.xy[kept[added], 1])
            np.add.at(count, (c[added], facing[added]), 1)
            d[grown] = count[grown].argmax(1) * w
            live = live[most[region[live]] >= n]
            at = live[size[live] >= 2]
            yield least[at], region[at], x[at] / size[at], y[at] / size[at], d[at]

    def curve(self, name: str, unit: np.ndarray, max_dist: float, *, again: bool = False, **params) -> list[tuple]:
        """(n, now, from then on), for every n up to the most trips in a cluster; both are SUMS over the regions that n
        trips still cut short, and over those that have no more than n.

        `unit` numbers trips by age. A region's last sums hold for every larger n. With `again` what is left is clustered
        anew, else a cluster of one detection is none.
        """
        label = self.cluster(name, **params)
        r, most = self._ranks(label, unit)
        steps = self._anew(r, most, name, **params) if again else self._grown(label, r, most)
        return [(n, now[0], last[0]) for n, now, last in self._sums(steps, most, np.ones((1, len(most)), bool), max_dist)]

    def curves(self, runs: list[tuple[str, dict]], unit: np.ndarray, max_dist: float, *, again: bool = False) -> list[tuple[str, list[tuple]]]:
        """(name, curve()) of each of `runs`, which are names and parameters.

        Regions in which a run's clusters are those of an earlier run are gone over once for both, unless `again`.
        """
        if again:
            return [(name, self.curve(name, unit, max_dist, again=True, **params)) for name, params in runs]
        n, n_regions, n_truths = len(self.ids), len(self.n_truths), len(self.truth)
        labels, as_in = [], []
        for k, (name, params) in enumerate(runs):
            label = self.cluster(name, **params)
            at = np.flatnonzero(label >= 0)
            _, head, to = np.unique(label[at], return_index=True, return_inverse=True)
            labels.append(np.full(n, -1))
            labels[k][at] = at[head][to]  # named by its first row, so that the same clusters have the same names
            same = np.full(n_regions, k)
            for j in range(k - 1, -1, -1):
                other = np.zeros(n_regions, bool)
                other[self.of[labels[j] != labels[k]]] = True
                same[~other] = j
            as_in.append(same)
        # the regions of the first run, and of each further run those that differ from all before, end to end
        rows = [np.flatnonzero(same[self.of] == k) for k, same in enumerate(as_in)]
        each = copy.copy(self)
        each.ids, each.xy, each.dir = (np.concatenate([c[at] for at in rows]) for c in (self.ids, self.xy, self.dir))
        each.of = np.concatenate([self.of[at] + k * n_regions for k, at in enumerate(rows)])
        each.truth, each.n_truths = np.tile(self.truth, (len(runs), 1)), np.tile(self.n_truths, len(runs))
        each.first_truth = np.concatenate([self.first_truth + k * n_truths for k in range(len(runs))])
        label = np.concatenate([np.where(labels[k][at] >= 0, labels[k][at] + k * n, -1) for k, at in enumerate(rows)])
        share = np.zeros((len(runs), len(runs) * n_regions), bool)
        for k, same in enumerate(as_in):
            share[k, same * n_regions + np.arange(n_regions)] = True
        r, most = each._ranks(label, np.concatenate([unit[at] for at in rows]))
        out: list[tuple[str, list[tuple]]] = [(name, []) for name, _ in runs]
        ends = [int(most[of].max(initial=0)) for of in share]
        for n, now, last in each._sums(each._grown(label, r, most), most, share, max_dist):
            for k, end in enumerate(ends):
                if n <= end:
                    out[k][1].append((n, now[k], last[k]))
        return out

    def _ranks(self, label: np.ndarray, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The rank of each detection's trip in its cluster, from 1, and 0 for noise; the highest rank in each region."""
        order = np.lexsort((unit, label))
        c, u = label[order], unit[order]
        first = np.concatenate([[True], c[1:] != c[:-1]])
        rank = np.cumsum(first | np.concatenate([[True], u[1:] != u[:-1]]))
        rank -= np.repeat(rank[first] - 1, np.diff(np.append(np.flatnonzero(first), len(c))))
        r = np.empty(len(rank), int)
        r[order] = rank
        r[label < 0] = 0
        most = np.zeros(len(self.n_truths), int)
        np.maximum.at(most, self.of, r)
        return r, most

    def _sums(self, steps: Iterator[tuple[np.ndarray, ...]], most: np.ndarray, share: np.ndarray, max_dist: float) -> Iterator[tuple[int, list[tuple], list[tuple]]]:
        """(n, now, from then on) for the predictions of each n; both hold SUMS for each row of `share`, which tells the
        regions that are summed."""
        for n, found in enumerate(steps, 1):
            hit, angle, m = self.matches(*found, max_dist)
            errors, sums = np.column_stack([angle, angle**2, m, m**2]), []
            for last in (False, True):
                p, w = ((most[found[1]] == n, most[found[1][hit]] == n) if last else (slice(None), slice(None)))
                all_, hits = share[:, found[1][p]], share[:, found[1][hit][w]]
                sums.append([(int(a), int(h), *e.tolist()) for a, h, e in zip(all_.sum(1), hits.sum(1), hits.astype(float) @ errors[w], strict=True)])
            yield n, *sums


#: What Regions.curve() sums: predictions, matches, their angles, square angles, metres and square metres.
SUMS = ["found", "hits", "ang", "ang2", "loc", "loc2"]
