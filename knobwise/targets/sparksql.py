"""Spark SQL itself as a target: a trial runs a group of queries under some session settings."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

from ..workloads.olap import GROUPS, TABLES, TEXTS, run_text

#: Settings that may be changed in a running session, with the values that a sweep tries.
KNOBS = {
    "spark.sql.shuffle.partitions": [2, 4, 8, 16, 64, 200], "spark.sql.autoBroadcastJoinThreshold": [-1, 262144, 10485760, 104857600], "spark.sql.files.maxPartitionBytes": [1048576, 16777216, 134217728],
    "spark.sql.adaptive.enabled": ["true", "false"], "spark.sql.codegen.wholeStage": ["true", "false"], "spark.sql.inMemoryColumnarStorage.batchSize": [1000, 10000, 50000],
}


#: The settings that Spark starts with.
DEFAULTS = {
    "spark.sql.shuffle.partitions": 200, "spark.sql.autoBroadcastJoinThreshold": 10485760, "spark.sql.files.maxPartitionBytes": 134217728,
    "spark.sql.adaptive.enabled": "true", "spark.sql.codegen.wholeStage": "true", "spark.sql.inMemoryColumnarStorage.batchSize": 10000,
}
#: Internal metrics of the engine by which a session is mapped to past ones.
METRICS = ("number of output rows", "size of files read", "scan time", "shuffle records written", "shuffle bytes written", "data size", "sort time", "peak memory", "time in aggregation build", "duration")
#: Multiples of the units in which the engine prints sizes and times, to bytes and milliseconds.
UNITS = {"B": 1.0, "KiB": 1024.0, "MiB": 1048576.0, "GiB": 1073741824.0, "TiB": 1099511627776.0, "ms": 1.0, "s": 1000.0, "m": 60000.0, "h": 3600000.0}


def printed_number(text: str) -> float | None:
    """The total of a metric as printed, in bytes or milliseconds where it has a unit; None where it has no number."""
    words = text.split("\n")[-1].split("(")[0].replace(",", "").split()
    try:
        return float(words[0]) * (UNITS.get(words[1], 1.0) if len(words) > 1 else 1.0)
    except (IndexError, ValueError):
        return None


def internal_metrics(spark: SparkSession, since: int) -> dict[str, float]:
    """Numeric metrics of the executions after the first ``since``, added up by name."""
    store = spark._jsparkSession.sharedState().statusStore()
    out: dict[str, float] = {}
    runs = store.executionsList()
    for i in range(since, runs.size()):
        e = runs.apply(i)
        values = store.executionMetrics(e.executionId())
        names = {m.accumulatorId(): m.name() for m in (e.metrics().apply(k) for k in range(e.metrics().size()))}
        for acc, name in names.items():
            v = values.get(acc)
            number = printed_number(v.get() if v.isDefined() else "")
            if number is not None:
                out[name] = out.get(name, 0.0) + number
    return out


#: By how much the engine takes files to grow in memory; 1 unless set, which makes any broadcast of well compressed columns look small.
GROWTH = "spark.sql.sources.fileCompressionFactor"


def table_schemas(spark: SparkSession, sf_dir: str) -> dict[str, StructType]:
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet").schema for t in TABLES}


def growth_in_memory(spark: SparkSession, sf_dir: str, schemas: dict[str, StructType] | None = None) -> float:
    """The most by which a table grows from its files to rows in memory, in the engine's own row sizes; no less than 1."""
    out = 1.0
    for t, schema in (schemas or table_schemas(spark, sf_dir)).items():
        df = spark.read.schema(schema).parquet(f"{sf_dir}/{t}.parquet")
        files = int(str(df._jdf.queryExecution().analyzed().stats().sizeInBytes())) / float(spark.conf.get(GROWTH))
        out = max(out, df.count() * (8 + df._jdf.schema().defaultSize()) / max(files, 1.0))  # the count reads footers only
    return out


def run_trial(spark: SparkSession, sf_dir: str, group: str, settings: dict[str, object], growth: float | None = None, schemas: dict[str, StructType] | None = None) -> dict:
    """One observation: total and worst query time of a group under the settings, and the engine's own metrics. Settings are put back afterwards.

    A limit on broadcasts then means bytes in memory, which the driver has to hold, not
    bytes in compressed files; ``growth`` is the ratio of both, measured if not given.
    ``schemas`` are read anew for each query if not given.
    """
    installed = settings | {GROWTH: growth or growth_in_memory(spark, sf_dir)}
    before = {k: spark.conf.get(k, None) for k in installed}
    since = spark._jsparkSession.sharedState().statusStore().executionsList().size()
    times = []
    try:
        began = time.perf_counter()
        for k, v in installed.items():
            spark.conf.set(k, str(v))
        reload = time.perf_counter() - began
        for q in GROUPS[group]:
            began = time.perf_counter()
            run_text(spark, sf_dir, TEXTS[f"tpch_q{q:02d}"], schemas).write.format("noop").mode("overwrite").save()
            times.append(time.perf_counter() - began)
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    return {"workload": group, "knobs": {k: str(v) for k, v in settings.items()}, "external": {"total_time": sum(times), "worst": max(times), "reload": reload}, "internal": internal_metrics(spark, since)}


class SparkTarget:
    """A group of queries whose settings are a point of the unit box; what a tuning session needs of a target. ``log`` holds the trials.

    What is measured of the tables once is taken over from ``other``, a target on the same folder.
    """

    names = list(KNOBS)

    def __init__(self, spark: SparkSession, sf_dir: str, group: str, other: SparkTarget | None = None):
        self.spark, self.sf_dir, self.group, self.log = spark, sf_dir, group, []
        self.schemas = other.schemas if other else table_schemas(spark, sf_dir)
        self.growth = other.growth if other else growth_in_memory(spark, sf_dir, self.schemas)

    @staticmethod
    def settings(point: np.ndarray) -> dict[str, object]:
        """Each coordinate picks one of its knob's values."""
        return {k: options[min(int(p * len(options)), len(options) - 1)] for p, (k, options) in zip(point, KNOBS.items(), strict=True)}

    @property
    def default(self) -> np.ndarray:
        return np.array([(KNOBS[k].index(v) + 0.5) / len(KNOBS[k]) for k, v in DEFAULTS.items()])

    def run(self, point: np.ndarray, period: int) -> float:
        trial = run_trial(self.spark, self.sf_dir, self.group, self.settings(point), self.growth, self.schemas)
        self.log.append({"knobs": trial["knobs"], "internal": trial["internal"], **trial["external"]})
        return trial["external"]["total_time"]

    def metrics(self, point: np.ndarray, period: int) -> np.ndarray:
        """Of the run before."""
        return np.array([self.log[-1]["internal"].get(m, 0.0) for m in METRICS])

    def clean(self, point: np.ndarray) -> float:
        """A live target has no reading without noise: the run before."""
        return self.log[-1]["total_time"]

    def optimum(self) -> float:
        """Unknown; zero makes regret the time itself."""
        return 0.0


def q_trial(spark, d) -> DataFrame:
    """A few live trials of the scan group; times differ from run to run."""
    growth = growth_in_memory(spark, d)
    rows = [run_trial(spark, d, "scan", {"spark.sql.shuffle.partitions": n}, growth) for n in (2, 8)]
    return spark.createDataFrame([(r["workload"], r["knobs"], r["external"], r["internal"]) for r in rows], "workload string, knobs map<string,string>, external map<string,double>, internal map<string,double>")


QUERIES = {"spark_target_trial": (q_trial, None)}
