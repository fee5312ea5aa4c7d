"""The angle functions for SQL. They are SQL expressions, so the optimiser sees through them."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

_FUNCTIONS = {
    "circ_gap(a DOUBLE, b DOUBLE) RETURNS DOUBLE": "180 - abs(180 - pmod(abs(a - b), 360))",
    "lin_gap(a DOUBLE, b DOUBLE) RETURNS DOUBLE": "abs(a - b)",
    "opposite(a DOUBLE) RETURNS DOUBLE": "pmod(a + 180, 360)",
    "chord(a DOUBLE) RETURNS DOUBLE": "2 * sin(radians(least(a, 180)) / 2)",
    "sector(a DOUBLE, n INT) RETURNS BIGINT": "floor(pmod(a + 180.0D / n, 360) / (360.0D / n))",
    "sector_mid(i BIGINT, n INT) RETURNS DOUBLE": "i * (360.0D / n)",
}


def register(spark: SparkSession) -> None:
    """Temporary functions circ_gap, lin_gap, opposite, chord, sector and sector_mid, and the table function fuzzy_arcs."""
    for head, body in _FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")

    @udtf(returnType="id bigint, group_no int")
    class FuzzyArcs:
        """Directional fuzzy c-means of one partition: fuzzy_arcs(TABLE(t) PARTITION BY k, c, m), t with id and dir."""

        def __init__(self):
            self.rows, self.c, self.m = [], 2, 2.0

        def eval(self, row, c: int, m: float):
            self.c, self.m = c, m
            self.rows.append((row["id"], float(row["dir"])))

        def terminate(self):
            import numpy as np

            from dirloc.operators.fuzzy import fit

            if self.rows:
                g = fit(np.array([d for _, d in self.rows]), np.ones(len(self.rows)), c=self.c, m=float(self.m), max_iter=180, min_impr=0.4820)
                for (i, _), k in zip(self.rows, g, strict=True):
                    yield i, int(k)

    spark.udtf.register("fuzzy_arcs", FuzzyArcs)
