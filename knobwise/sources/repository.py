"""The repository of trials: partitioned by system, version and hardware, appended to, and read in slices."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..fixtures import WITH_TRIALS, trials
from .configs import scratch

KEYS = ("dbms", "version", "hardware")


class Repository:
    """Trials under one path. Versions of a system are never mixed: a slice names one of each, so only its files are read."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def append(self, df: DataFrame) -> None:
        """Add trials; within a partition rows lie by workload, so that a workload's row groups can be skipped to."""
        df.repartition(*KEYS).sortWithinPartitions(*KEYS, "workload").write.mode("append").partitionBy(*KEYS).parquet(self.path)

    def slice(self, dbms: str, version: str, hardware: int | None = None, workload: str | None = None) -> DataFrame:
        out = self.spark.read.parquet(self.path).where((F.col("dbms") == dbms) & (F.col("version") == version))
        if hardware is not None:
            out = out.where(F.col("hardware") == hardware)
        return out if workload is None else out.where(F.col("workload") == workload)

    def without(self, workload: str) -> DataFrame:
        """All trials but a workload's, as for an experiment that must not know it."""
        return self.spark.read.parquet(self.path).where(F.col("workload") != workload)


def write_recommendations(best: DataFrame, knobs: list[str], path: str) -> DataFrame:
    """One JSON object per workload with its settings by knob and the latency seen; returned as read back with its schema. A null setting is left out of its object."""
    rows = best.select("workload", F.struct(*knobs).alias("knobs"), "latency")
    rows.write.json(path)
    return best.sparkSession.read.schema(rows.schema).json(path)


def write_bucketed(df: DataFrame, key: str, buckets: int, name: str, path: str) -> DataFrame:
    """A table of files bucketed by a key, so that grouping and joining by it need no exchange."""
    df.write.bucketBy(buckets, key).sortBy(key).option("path", path).saveAsTable(name)
    return df.sparkSession.table(name)


def q_recommendation(spark, d):
    """The best configuration of each workload, through the JSON sink."""
    knobs = ["mem", "log", "disc"]
    best = trials(spark, d).groupBy("workload").agg(F.min(F.struct(F.round("latency", 9).alias("latency"), "trial_key", *knobs)).alias("b")).select("workload", *[f"b.{k}" for k in knobs], "b.latency")
    back = write_recommendations(best, knobs, f"{scratch(spark)}/advice-{uuid.uuid4().hex}")
    return back.select("workload", *[F.round(f"knobs.{k}", 6).alias(k) for k in knobs], F.round("latency", 6).alias("latency"))


def q_bucketed(spark, d):
    tag = uuid.uuid4().hex
    t = write_bucketed(trials(spark, d).select("config", "latency"), "config", 8, f"trials_by_config_{tag[:12]}", f"{scratch(spark)}/buckets-{tag}")
    return t.groupBy("config").agg(F.count("*").alias("n"), F.round(F.avg("latency"), 5).alias("latency"))


def q_slice(spark, d):
    repo = Repository(spark, f"{scratch(spark)}/repo-{uuid.uuid4().hex}")
    repo.append(trials(spark, d).select(*KEYS, "workload", "config", "latency"))
    return repo.slice("N", "F", 2).groupBy("workload").agg(F.count("*").alias("n"), F.round(F.avg("latency"), 5).alias("latency"))


QUERIES = {
    "repo_slice": (q_slice, f"{WITH_TRIALS} SELECT workload, count(*) AS n, round(avg(latency), 5) AS latency FROM trials WHERE dbms = 'N' AND version = 'F' AND hardware = 2 GROUP BY 1"),
    "recommendation_json": (q_recommendation, f"{WITH_TRIALS} SELECT workload, round(mem, 6)::DOUBLE AS mem, round(log, 6)::DOUBLE AS log, round(disc, 6)::DOUBLE AS disc, round(latency, 6) AS latency FROM trials QUALIFY row_number() OVER (PARTITION BY workload ORDER BY round(latency, 9), trial_key) = 1"),
    "trials_bucketed": (q_bucketed, f"{WITH_TRIALS} SELECT config, count(*) AS n, round(avg(latency), 5) AS latency FROM trials GROUP BY 1"),
}
