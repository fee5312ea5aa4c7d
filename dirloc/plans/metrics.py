"""What a run costs: rows through named points of a plan, shuffles, seconds."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F


class Metrics:
    """Counts rows where it is asked to."""

    def __init__(self):
        self.seen: dict[str, Observation] = {}
        self.counted: dict[str, int] = {}
        self.seconds: dict[str, float] = {}

    def capture(self, df: DataFrame, name: str) -> DataFrame:
        """Counts the rows in the jobs that run anyway."""
        self.seen[name] = Observation(name)
        return df.observe(self.seen[name], F.count(F.lit(1)).alias("rows"))

    def count(self, **tables: DataFrame) -> None:
        """Adds the rows of tables that are there already."""
        for name, df in tables.items():
            self.counted[name] = self.counted.get(name, 0) + df.count()
        self.counted["passes"] = self.counted.get("passes", 0) + 1

    def timed(self, name: str, run: Callable[[], object]) -> object:
        began = time.perf_counter()
        out = run()
        self.seconds[name] = time.perf_counter() - began
        return out

    def rows(self) -> dict[str, int]:
        return self.counted | {k: v.get["rows"] for k, v in self.seen.items()}


def exchanges(df: DataFrame) -> int:
    """How many shuffles a plan has."""
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning")
