"""How many knobs a session tunes at a time."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FixedKnobs:
    """The same number throughout."""

    n: int

    def at(self, minutes: float) -> int:
        return self.n

    def column(self, minutes: Column, most: int) -> Column:
        return F.least(F.lit(most), F.lit(self.n))


@dataclass(frozen=True)
class IncrementalKnobs:
    """A few at first, some more after each interval."""

    start: int = 4
    step: int = 2
    every: float = 60.0

    def at(self, minutes: float) -> int:
        return self.start + self.step * int(minutes // self.every)

    def column(self, minutes: Column, most: int) -> Column:
        return F.least(F.lit(most), F.lit(self.start) + F.lit(self.step) * F.floor(minutes / F.lit(self.every)).cast("int"))


def q_schedule(spark, d):
    return spark.range(180).select((F.col("id") * 5).alias("minute"), IncrementalKnobs().column(F.col("id") * 5, 16).alias("knobs"))


QUERIES = {"incremental_schedule": (q_schedule, "SELECT i * 5 AS minute, CAST(least(16, 4 + 2 * (i * 5 // 60)) AS INT) AS knobs FROM range(180) r(i)")}
