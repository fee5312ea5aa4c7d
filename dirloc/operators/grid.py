"""Pairs within a distance, by an equi-join on grid cells."""

from __future__ import annotations

from collections.abc import Callable
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirloc.functions.angles import circ_gap

#: Of two rows a and b, by column name: how far apart they count as, and how far they may be.
Residual = Callable[[Callable[[str], Column], Callable[[str], Column]], Column]


def square_distance(coords: list[str]) -> Callable[[Callable[[str], Column], Callable[[str], Column]], Column]:
    def of(a: Callable[[str], Column], b: Callable[[str], Column]) -> Column:
        out = F.lit(0.0)
        for c in coords:
            d = (a(c) - b(c)).cast("double")
            out = out + d * d
        return out

    return of


def _cell(c: str, size: float) -> Column:
    return F.floor(F.col(c) / F.lit(float(size))).cast("long")


def _ring_buckets(width: float | None) -> int:
    """Equal buckets of a circle that are at least `width` wide; under 3 they tell nothing apart."""
    n = int(360 // width) if width else 0
    return n if n >= 3 else 0


def pairs(df: DataFrame, *, keys: list[str], coords: list[str], eps: float, id: str = "id", residual: Residual | None = None, ring: tuple[str, float] | None = None, extra: list[str] | None = None) -> DataFrame:
    """(a, b, d2): every two rows with equal `keys` within `eps`, once, a the lesser id; d2 is the square distance.

    A cell is `eps` wide; a row meets those of its own cell and of half the cells around it, so each two meet once.
    `residual` replaces the square distance, which is never greater. `ring` is a direction and the greatest gap that
    can pass: rows then also share a bucket of the circle or have neighbouring ones.
    """
    n = _ring_buckets(ring[1]) if ring else 0
    wide = [*coords, *([ring[0]] if ring and ring[0] not in coords else []), *(extra or [])]
    wide = list(dict.fromkeys(wide))
    cells = [_cell(c, eps).alias(f"c{i}") for i, c in enumerate(coords)]
    bucket = [F.least(F.floor(F.pmod(F.col(ring[0]), F.lit(360)) / (360.0 / n)), F.lit(n - 1)).cast("long").alias("cr")] if n else []
    base = df.select(*keys, id, *wide, *cells, *bucket)
    names = [f"c{i}" for i in range(len(coords))] + (["cr"] if n else [])
    half = [o for o in product((-1, 0, 1), repeat=len(coords)) if o >= (0,) * len(coords)]
    turns = (-1, 0, 1) if n else (0,)
    offsets = [(*o, t) if n else o for o in half for t in turns if any(o) or t >= 0]
    at = F.explode(F.array(*[F.struct(*[F.lit(v).cast("long").alias(f"o{i}") for i, v in enumerate(o)]) for o in offsets])).alias("o")
    left = base.select(*[F.col(c).alias(f"a_{c}") for c in [*keys, id, *wide]], *names, at)
    moved = [(F.pmod(F.col(c) + F.col(f"o.o{i}"), F.lit(n)) if c == "cr" else F.col(c) + F.col(f"o.o{i}")).alias(f"m{i}") for i, c in enumerate(names)]
    same = F.col("o.o0") == 0
    for i in range(1, len(names)):
        same = same & (F.col(f"o.o{i}") == 0)
    left = left.select(*[f"a_{c}" for c in [*keys, id, *wide]], *moved, same.alias("own"))
    right = base.select(*[F.col(c).alias(f"b_{c}") for c in [*keys, id, *wide]], *names)
    on = [F.col(f"a_{k}").eqNullSafe(F.col(f"b_{k}")) for k in keys] + [F.col(f"m{i}") == F.col(c) for i, c in enumerate(names)]
    met = left.join(right, on).where(~F.col("own") | (F.col(f"a_{id}") < F.col(f"b_{id}")))
    a, b = (lambda c: F.col(f"a_{c}")), (lambda c: F.col(f"b_{c}"))
    d2 = (residual or square_distance(coords))(a, b)
    met = met.withColumn("d2", d2).where(F.col("d2") <= F.lit(float(eps) ** 2))
    return met.select(F.least(f"a_{id}", f"b_{id}").alias("a"), F.greatest(f"a_{id}", f"b_{id}").alias("b"), "d2")


def near(left: DataFrame, right: DataFrame, *, keys: list[str], coords: list[str], eps: float) -> DataFrame:
    """Rows of `left` (columns as l_*) with those of `right` (r_*) within `eps`, equal in `keys`; `d2` as in pairs().

    A cell is twice `eps` wide: a row of `left` stands in its own, one of `right` in each that its reach touches, two to
    an axis, so both meet once.
    """
    size, reach = 2.0 * eps, eps * (1 + 1e-9)
    a = left.select(*[F.col(c).alias(f"l_{c}") for c in left.columns], *[_cell(c, size).alias(f"m{i}") for i, c in enumerate(coords)])
    at = lambda c, by: F.floor((F.col(f"r_{c}") + F.lit(by)) / F.lit(size)).cast("long")
    b = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns])
    for i, c in enumerate(coords):
        b = b.select("*", F.explode(F.sequence(at(c, -reach), at(c, reach))).alias(f"c{i}"))
    met = a.join(b, [F.col(f"l_{k}") == F.col(f"r_{k}") for k in keys] + [F.col(f"m{i}") == F.col(f"c{i}") for i in range(len(coords))])
    d2 = square_distance(coords)(lambda c: F.col(f"l_{c}"), lambda c: F.col(f"r_{c}"))
    return met.withColumn("d2", d2).where(F.col("d2") <= F.lit(float(eps) ** 2)).drop(*[f"m{i}" for i in range(len(coords))], *[f"c{i}" for i in range(len(coords))])


def chord_residual(scale: float, direction: str = "dir", coords: tuple[str, str] = ("x_mm", "y_mm")) -> Residual:
    """Place and direction together: the square of the distance plus that of the chord times `scale`."""

    def of(a: Callable[[str], Column], b: Callable[[str], Column]) -> Column:
        c = scale * 2 * F.sin(F.radians(circ_gap(a(direction), b(direction)).cast("double")) / 2)
        return square_distance(list(coords))(a, b) + c * c

    return of
