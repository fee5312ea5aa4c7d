"""Small cells, all of whose points are within reach of each other, and which cells beside each other are linked.

A cell of a clustering by reach counts as one vertex: its points need no pairs among themselves. Of two cells only one
pair of points within reach matters. Where few points meet, all are tried; where many do, both cells are halved again
and again: of each part one point is tried, parts that lie too far apart are dropped, and the first hit settles it.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import cached_property
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.operators import grid
from dirloc.plans.lineage import cut

#: Two cells whose numbers of points multiply to no more than this are compared point by point.
DIRECT = 1024
LEVELS = 62


@dataclass(frozen=True)
class Cells:
    """Cells for distances over `coords` and, if given, `circle`: a direction's column and the radius that it counts at."""

    coords: tuple[str, ...]
    eps: float
    circle: tuple[str, float] | None = None

    @cached_property
    def side(self) -> float:
        return self.eps / math.sqrt(len(self.coords) + 2 * bool(self.circle)) * (1 - 1e-9)

    @cached_property
    def turns(self) -> int:
        """Buckets of the circle; the chord of one is within the share of the reach that the sides leave."""
        if not self.circle:
            return 1
        budget = self.eps * math.sqrt(2 / (len(self.coords) + 2)) * (1 - 1e-9) / (2 * self.circle[1])
        return 1 if budget >= 1 else math.ceil(360 / math.degrees(2 * math.asin(budget)))

    @cached_property
    def names(self) -> list[str]:
        return [f"c{i}" for i in range(len(self.coords))] + (["cr"] if self.turns > 1 else [])

    @cached_property
    def place(self) -> list[str]:
        return list(dict.fromkeys([*self.coords, *([self.circle[0]] if self.circle else [])]))

    def at(self, level: int = 0) -> list[Column]:
        """The cell of a row, halved `level` times."""
        out = [F.floor(F.col(c) / F.lit(self.side / 2**level)).cast("long") for c in self.coords]
        if self.turns > 1:
            n = self.turns << level
            out.append(F.least(F.floor(F.pmod(F.col(self.circle[0]), F.lit(360)) / F.lit(360.0 / self.turns / 2**level)), F.lit(n - 1)).cast("long"))
        return [c.alias(n) for c, n in zip(out, self.names, strict=True)]

    def square(self) -> grid.Residual:
        return grid.chord_residual(self.circle[1], self.circle[0], self.coords) if self.circle else grid.square_distance(list(self.coords))

    def _chord(self, buckets: float, level: int = 0) -> float:
        return 2 * self.circle[1] * math.sin(math.radians(min(180.0, buckets * 360.0 / self.turns / 2**level)) / 2)

    def offsets(self) -> list[tuple[int, ...]]:
        """Where cells lie that may hold points within reach, each two cells once; those of one place meet twice."""
        most = math.ceil(self.eps / self.side)
        out = []
        for o in product(range(-most, most + 1), repeat=len(self.coords)):
            gap = sum((max(0, abs(x) - 1) * self.side) ** 2 for x in o)
            for t in range(self.turns):
                chord = self._chord(max(0, min(t, self.turns - t) - 1)) if t else 0.0
                if (o > (0,) * len(o) or (not any(o) and t)) and gap + chord**2 <= self.eps**2:
                    out.append((*o, t)[: len(self.names)])
        return out

    def beside(self, boxes: DataFrame, keys: list[str]) -> DataFrame:
        """(a, b, ma, mb): pairs of cells of a table (keys, cell, m, names) that may hold points within reach."""
        o = F.explode(F.array(*[F.struct(*[F.lit(v).cast("long").alias(n) for v, n in zip(x, self.names, strict=True)]) for x in self.offsets()])).alias("o")
        left = boxes.select(*[F.col(k).alias(f"_{k}") for k in keys], F.col("cell").alias("a"), F.col("m").alias("ma"), *self.names, o)
        moved = [F.col(n) + F.col(f"o.{n}") for n in self.names]
        if self.turns > 1:
            moved[-1] = F.pmod(moved[-1], F.lit(self.turns))
        same = F.lit(len(self.names) > len(self.coords))
        for n in self.names[: len(self.coords)]:
            same = same & (F.col(f"o.{n}") == 0)
        left = left.select(*[f"_{k}" for k in keys], "a", "ma", *[m.alias(f"_{n}") for m, n in zip(moved, self.names, strict=True)], same.alias("_same"))
        right = boxes.select(*keys, F.col("cell").alias("b"), F.col("m").alias("mb"), *self.names)
        on = [F.col(f"_{k}").eqNullSafe(F.col(k)) for k in keys] + [F.col(f"_{n}") == F.col(n) for n in self.names]
        return left.join(right, on).where("not _same or a < b").select("a", "b", "ma", "mb")

    def met(self, pairs: DataFrame, points: DataFrame, more: list[str] = []) -> DataFrame:  # noqa: B006  never changed
        """The pairs of points within reach of pairs of cells, with the points' columns `more` as a_* and b_*."""
        side = lambda s: points.select(F.col("cell").alias(s), *[F.col(c).alias(f"{s}_{c}") for c in dict.fromkeys([*self.place, *more])])
        d2 = self.square()(lambda c: F.col(f"a_{c}"), lambda c: F.col(f"b_{c}"))
        return pairs.join(side("a"), "a").join(side("b"), "b").where(d2 <= F.lit(float(self.eps) ** 2))

    def linked(self, pairs: DataFrame, points: DataFrame) -> DataFrame:
        """(a, b): the pairs of cells (a, b, ma, mb) that have points (cell, place) within reach of each other."""
        few = self.met(pairs.where(F.col("ma") * F.col("mb") <= DIRECT), points).select("a", "b").distinct()
        many = pairs.where(F.col("ma") * F.col("mb") > DIRECT).select("a", "b")
        return few if many.isEmpty() else few.unionByName(self._halved(cut(many), points))

    def _halved(self, pairs: DataFrame, points: DataFrame) -> DataFrame:
        here = pairs.select(F.col("a").alias("cell")).union(pairs.select("b")).distinct()
        crowd = cut(points.join(here, "cell", "left_semi").select("cell", *self.place))
        roots = crowd.groupBy("cell").agg(F.min(F.struct(*self.at())).alias("n"))
        whole = lambda s: roots.select(F.col("cell").alias(s), *[F.col("n")[n].alias(f"{s}_{n}") for n in self.names])
        state, found = cut(pairs.join(whole("a"), "a").join(whole("b"), "b")), None
        d2 = self.square()(lambda c: F.col("ar")[c], lambda c: F.col("br")[c])
        for level in range(1, LEVELS):
            parts = crowd.groupBy("cell", *self.at(level)).agg(F.min(F.struct(*self.place)).alias("r"), F.count("*").alias("m"))
            side = lambda s: parts.select(F.col("cell").alias(s), *[F.shiftright(n, 1).alias(f"{s}_{n}") for n in self.names], *[F.col(n).alias(f"{s}n_{n}") for n in self.names], F.col("r").alias(f"{s}r"), F.col("m").alias(f"{s}m"))  # noqa: B023, E731
            near = state.join(side("a"), ["a", *[f"a_{n}" for n in self.names]]).join(side("b"), ["b", *[f"b_{n}" for n in self.names]])
            near = cut(near.select("a", "b", *[f"{s}n_{n}" for s in "ab" for n in self.names], (d2 <= F.lit(float(self.eps) ** 2)).alias("hit"), ((F.col("am") == 1) & (F.col("bm") == 1)).alias("last")))
            hit = near.where("hit").select("a", "b").distinct()
            found = hit if found is None else found.unionByName(hit)
            open_ = near.where(~F.col("last") & (self._least(level) <= F.lit(self.eps**2 * (1 + 1e-9)))).join(hit, ["a", "b"], "left_anti")
            state = cut(open_.select("a", "b", *[F.col(f"{s}n_{n}").alias(f"{s}_{n}") for s in "ab" for n in self.names]))
            if state.isEmpty():
                return found
        raise RuntimeError("cells did not come apart")

    def _least(self, level: int) -> Column:
        """The least square distance that two parts can have."""
        out, size = F.lit(0.0), self.side / 2**level
        for n in self.names:
            gap = F.abs(F.col(f"an_{n}") - F.col(f"bn_{n}"))
            if n == "cr":
                gap = F.least(gap, (self.turns << level) - gap)
            gap = F.greatest(gap - 1, F.lit(0)).cast("double")
            d = gap * size if n != "cr" else 2 * self.circle[1] * F.sin(F.radians(F.least(gap * (360.0 / self.turns / 2**level), F.lit(180.0))) / 2)
            out = out + d * d
        return out
