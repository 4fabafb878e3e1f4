"""Choices between plans of equal meaning, by size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Centres up to which they travel as one broadcast array; beyond that a join by cells is needed.
ARRAY_CENTRES = 2_000


def largest_group(df: DataFrame, keys: list[str]) -> int:
    """Rows of the largest group, from one pre-aggregated count."""
    row = (df.groupBy(*keys) if keys else df.groupBy()).agg(F.count("*").alias("n")).agg(F.max("n").alias("n")).first()
    return int(row["n"] or 0)


def quantile(df: DataFrame, keys: list[str], value: str, q: float | list[float], limit: int | None = None) -> Column:
    """An exact quantile, or, where the caller gives a limit and a group has more rows, a mergeable sketch (relative rank error 1e-4)."""
    if limit is None or largest_group(df, keys) <= limit:
        return F.percentile(value, F.array(*[F.lit(x) for x in q]) if isinstance(q, list) else q)
    return F.percentile_approx(value, q, 10_000)


def hot_keys(df: DataFrame, keys: list[str], share: float = 0.01) -> DataFrame:
    """Keys that hold more than a share of all rows: at most 1 / share of them, so their table may be broadcast."""
    total = df.count()
    return df.groupBy(*keys).agg(F.count("*").alias("n")).where(F.col("n") > total * share)


def salted_sum(df: DataFrame, keys: list[str], value: str, salts: int = 32) -> DataFrame:
    """A sum in two steps, so that no task gets all rows of a hot key even where partial sums are of no help."""
    part = df.groupBy(*keys, F.pmod(F.xxhash64(*df.columns), F.lit(salts)).alias("__salt")).agg(F.sum(value).alias("s"), F.count("*").alias("n"))
    return part.groupBy(*keys).agg(F.sum("s").alias("total"), F.sum("n").alias("n"))
