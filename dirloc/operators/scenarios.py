"""Subsets of the workloads by kind of junction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirloc.sources.fixtures import KINDS


def pick(det: DataFrame, truth: DataFrame, kind: str) -> tuple[DataFrame, DataFrame]:
    """The signs of one kind of junction and the sightings of them."""
    t = truth.where(F.col("kind") == KINDS.index(kind))
    return det.join(t.select(F.col("sign_id").alias("planted_sign")), "planted_sign", "left_semi"), t
