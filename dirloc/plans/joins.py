"""Joins whose left side may have a third of its rows in one key."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.plans.lineage import cut

#: A key of more rows than this is heavy. Heavy keys' rows of the other side are broadcast up to so many bytes in all.
HEAVY, MOST_BYTES = 20_000, 64 << 20


def _bytes(df: DataFrame) -> int:
    """About how many bytes all rows have."""
    width = F.lit(16 * len(df.columns))
    for name, kind in df.dtypes:
        if kind in ("string", "binary"):
            width = width + F.coalesce(F.octet_length(name), F.lit(0))
        elif kind.startswith("array"):
            width = width + 8 * F.greatest(F.size(name), F.lit(0))
    return df.agg(F.sum(width)).first()[0] or 0


def split(left: DataFrame, right: DataFrame, on: list[str], *, how: str = "inner", heavy: int = HEAVY) -> DataFrame:
    """`left` joined with `right`, which has a row for each key; `how` is inner, left or left_semi.

    Heavy keys of `left` are counted after partial sums. There are at most rows / `heavy` of them; their rows of `right`
    are broadcast, so that the left rows of a heavy key stay in the tasks they are in, and all others are shuffled. If
    the heavy keys' rows are too large to be broadcast, all are shuffled. Without heavy keys `right` is not touched here;
    else it is searched for them where it lies. Null keys match nothing.
    """
    keys = cut(left.groupBy(*on).agg(F.count("*").alias("_k")).where(F.col("_k") > heavy).select(*on))
    size = _bytes(keys)
    few = cut(right.join(F.broadcast(keys) if size <= MOST_BYTES else keys, on, "left_semi")) if size else keys
    size = size and _bytes(few)
    if not size or size > MOST_BYTES:
        return left.join(right, on, how)
    flagged = left.join(F.broadcast(few.select(*on, F.lit(True).alias("_heavy"))), on, "left")
    hot = flagged.where("_heavy").drop("_heavy")
    rest = flagged.where("_heavy is null").drop("_heavy").join(right, on, how)
    return (hot if how == "left_semi" else hot.join(F.broadcast(few), on, how)).select(*rest.columns).unionByName(rest)
