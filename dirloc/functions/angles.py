"""Compass directions in degrees, as column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

SECTORS = 36


def _col(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def normal(a: Column | str) -> Column:
    """In [0, 360)."""
    return F.pmod(_col(a), F.lit(360))


def circ_gap(a: Column | str, b: Column | str) -> Column:
    """The way round the circle that is shorter, 0 to 180."""
    return 180 - F.abs(180 - F.pmod(F.abs(_col(a) - _col(b)), F.lit(360)))


def lin_gap(a: Column | str, b: Column | str) -> Column:
    """The difference on a line, blind to north."""
    return F.abs(_col(a) - _col(b))


def opposite(a: Column | str) -> Column:
    return normal(_col(a) + 180)


def unit(a: Column | str) -> tuple[Column, Column]:
    """The point of the unit circle."""
    return F.cos(F.radians(_col(a))), F.sin(F.radians(_col(a)))


def chord(degrees: float) -> float:
    """The straight distance of two points of the unit circle that lie so far apart on it."""
    if degrees <= 0:
        raise ValueError("the angle limit must be over 0")
    return 2 * math.sin(math.radians(min(degrees, 180.0)) / 2)


def chord_of(gap: Column) -> Column:
    return 2 * F.sin(F.radians(gap) / 2)


def balance(eps: float, max_angle: float) -> float:
    """Units of place that a unit of chord counts as, so that both budgets run out together."""
    return eps / chord(max_angle)


def sector(a: Column | str, n: int = SECTORS) -> Column:
    """0 to n - 1; sector 0 straddles north, a sector holds its lower edge."""
    w = 360.0 / n
    return F.floor(F.pmod(_col(a) + w / 2, F.lit(360)) / w)


def sector_mid(i: Column, n: int = SECTORS) -> Column:
    return i * (360.0 / n)
