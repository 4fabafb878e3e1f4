"""What the tuner is compared with: defaults, scripts, presets, experts, searches without history."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import TRIALS, table, trials
from ..functions.scalar import uniform_col
from .collect import CATALOGUE_SQL, RANGES, catalogue


def latin_hypercube_array(n: int, d: int, seed: int = 0) -> np.ndarray:
    """n points in the unit box, one in each of n strata of every coordinate."""
    rng = np.random.default_rng(seed)
    return np.column_stack([(rng.permutation(n) + rng.random(n)) / n for _ in range(d)])


def latin_hypercube(spark: SparkSession, ranges: dict[str, tuple[float, float]], n: int, seed: int, jitter: bool = False) -> DataFrame:
    """The same with ranks of md5, so that SQL gives the same design; n is the size of a first set of configurations."""
    rows = spark.range(n)
    for knob, (lo, hi) in ranges.items():
        rank = F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit(knob), F.col("id").cast("string")))))
        at = rank - (uniform_col(seed, "j", knob, F.col("id")) if jitter else F.lit(0.5))
        rows = rows.withColumn(knob, F.lit(lo) + at / n * F.lit(hi - lo))
    return rows


def default_config(knobs: DataFrame) -> DataFrame:
    return knobs.select("knob", F.col("preset").alias("setting"))


#: Rules of the metric script: metric, bound beyond which it speaks, knob, factor by which it raises the knob's lower bound.
METRIC_RULES = [("pages_read", 500.0, "mem", 1.5), ("log_flush", 150.0, "log", 1.25), ("rows_sorted", 80.0, "disc", 0.8), ("net_bytes", 45.0, "tax", 0.9)]


def metric_advisor(observed: DataFrame, rules: list[tuple[str, float, str, float]], keys: list[str] = ["workload"]) -> DataFrame:  # noqa: B006
    """(keys, knob, factor, metric): what static rules on observed metrics say; to be followed and asked again until nothing is said."""
    table = observed.sparkSession.createDataFrame(rules, "metric string, bound double, knob string, factor double")
    return observed.join(F.broadcast(table), "metric").where(F.col("value") > F.col("bound")).select(*keys, "knob", "factor", "metric")


def iterate_advisor(settings: dict[str, float], observe, rules=METRIC_RULES, most: int = 20) -> tuple[dict[str, float], int]:
    """Follow the script until it is silent: (settings, rounds)."""
    for k in range(most):
        metrics = observe(settings)
        said = [(knob, f) for metric, bound, knob, f in rules if metrics.get(metric, 0.0) > bound]
        said = [(knob, f) for knob, f in said if min(1.0, max(0.01, settings[knob]) * f) != settings[knob]]
        if not said:
            return settings, k
        settings = settings | {knob: min(1.0, max(0.01, settings[knob]) * f) for knob, f in said}
    return settings, most


def rule_advisor(ram_gb, kind):
    """Settings from memory and class of workload by formula, without looking at any metric (columns in, columns out)."""
    oltp = kind == "oltp"
    return {
        "buffer_gb": F.round(ram_gb * F.when(oltp, 0.25).otherwise(0.4), 3), "cache_hint_gb": F.round(ram_gb * 0.75, 3), "work_mb": F.round(ram_gb * 1024 * F.when(oltp, 0.01).otherwise(0.05), 3),
        "log_files": F.when(oltp, 32).otherwise(128), "checkpoint_share": F.when(oltp, 0.7).otherwise(0.9),
    }


def coordinate_tuner(run, start: np.ndarray, periods: int, step: float = 0.25) -> list[float]:
    """One knob at a time, keep what helps, halve the step after a round without gain."""
    x, best, out, k, since = start.copy(), run(start), [], 0, 0
    out.append(best)
    while len(out) < periods:
        for sign in (1, -1):
            if len(out) >= periods:
                break
            z = x.copy()
            z[k] = min(1, max(0, z[k] + sign * step))
            got = run(z)
            out.append(min(best, got))
            if got < best:
                x, best, since = z, got, -1
                break
        since += 1
        k = (k + 1) % len(x)
        if since >= len(x):
            step, since = step / 2, 0
    return out


def grid_configs(spark: SparkSession, ranges: dict[str, tuple[float, float]], steps: int) -> DataFrame:
    """All combinations of evenly spaced settings, from one range of numbers."""
    n = steps ** len(ranges)
    cols = [(F.lit(lo) + F.floor(F.col("id") / F.lit(steps**i)) % steps / F.lit(steps - 1) * F.lit(hi - lo)).alias(k) for i, (k, (lo, hi)) in enumerate(ranges.items())]
    return spark.range(n).select("id", *cols)


def q_rules(spark, d):
    from ..fixtures import KEPT, long_metrics, trials

    seen = long_metrics(trials(spark, d), ["workload"], KEPT).groupBy("workload", "metric").agg(F.avg("value").alias("value"))
    return metric_advisor(seen, METRIC_RULES)


def _rules_sql():
    from ..fixtures import KEPT, TRIALS, long_sql

    rules = ", ".join(map(str, METRIC_RULES))
    return f"WITH {TRIALS}, l AS ({long_sql(['workload'], KEPT)}), s AS (SELECT workload, metric, avg(value) AS value FROM l GROUP BY 1, 2) SELECT workload, knob, CAST(factor AS DOUBLE) AS factor, metric FROM s JOIN (VALUES {rules}) r(metric, bound, knob, factor) USING (metric) WHERE value > bound"


#: Every customer stands for an installation: memory in GB from the size of its balance, class of workload from its segment.
_INSTALLATIONS = ["c_custkey AS id", "CAST(floor(abs(c_acctbal) / 100) + 1 AS DOUBLE) AS ram_gb", "CASE WHEN c_mktsegment IN ('BUILDING', 'MACHINERY') THEN 'oltp' ELSE 'olap' END AS kind"]


def q_static(spark, d):
    rows = table(spark, d, "customer").selectExpr(*_INSTALLATIONS)
    return rows.select("id", "ram_gb", "kind", *[c.alias(n) for n, c in rule_advisor(F.col("ram_gb"), F.col("kind")).items()])


_KNOBS = ["mem", "log", "disc", "tax", "line", "flush", "durable"]


def q_default(spark, d):
    """Every workload's trials that ran with the default of a knob: how many, and their latency."""
    long = trials(spark, d).select("workload", "latency", *[F.col(k).cast("string").alias(k) for k in _KNOBS]).unpivot(["workload", "latency"], _KNOBS, "knob", "setting")
    ran = long.join(F.broadcast(default_config(catalogue(spark))), ["knob", "setting"])  # a row per knob
    return ran.groupBy("workload", "knob", "setting").agg(F.count("*").alias("n"), F.round(F.avg("latency"), 5).alias("latency"))


_LHS = "SELECT id, " + ", ".join(f"round({lo} + (row_number() OVER (ORDER BY md5(concat_ws('|', '3', '{k}', id))) - 0.5) / 10 * {hi - lo}, 6) AS {k}" for k, (lo, hi) in RANGES.items()) + " FROM range(10) r(id)"

QUERIES = {
    "baseline_default": (
        q_default,
        f"WITH {TRIALS}, l AS (SELECT workload, latency, unnest([{', '.join(repr(k) for k in _KNOBS)}]) AS knob, unnest([{', '.join(f'CAST({k} AS VARCHAR)' for k in _KNOBS)}]) AS setting FROM trials) SELECT workload, knob, setting, count(*) AS n, round(avg(latency), 5) AS latency FROM l JOIN (SELECT knob, preset AS setting FROM {CATALOGUE_SQL}) USING (knob, setting) GROUP BY 1, 2, 3",
    ),
    "latin_hypercube": (lambda s, d: latin_hypercube(s, RANGES, 10, 3).select("id", *[F.round(k, 6).alias(k) for k in RANGES]), _LHS),
    "grid_search_configs": (
        lambda s, d: grid_configs(s, {"mem": (0.2, 1.0), "log": (0.2, 1.0), "disc": (0.0, 1.0)}, 5).select("id", F.round("mem", 6).alias("mem"), F.round("log", 6).alias("log"), F.round("disc", 6).alias("disc")),
        "SELECT i AS id, round(0.2 + (i % 5) / 4.0 * 0.8, 6)::DOUBLE AS mem, round(0.2 + (i // 5 % 5) / 4.0 * 0.8, 6)::DOUBLE AS log, round((i // 25 % 5) / 4.0, 6)::DOUBLE AS disc FROM range(125) r(i)",
    ),
    "advisor_metric_rules": (q_rules, _rules_sql()),
    "advisor_static_rules": (
        q_static,
        f"""SELECT id, ram_gb, kind, round(ram_gb * CASE WHEN kind = 'oltp' THEN 0.25 ELSE 0.4 END, 3)::DOUBLE AS buffer_gb, round(ram_gb * 0.75, 3)::DOUBLE AS cache_hint_gb, round(ram_gb * 1024 * CASE WHEN kind = 'oltp' THEN 0.01 ELSE 0.05 END, 3)::DOUBLE AS work_mb,
        CASE WHEN kind = 'oltp' THEN 32 ELSE 128 END AS log_files, (CASE WHEN kind = 'oltp' THEN 0.7 ELSE 0.9 END)::DOUBLE AS checkpoint_share FROM (SELECT {", ".join(_INSTALLATIONS)} FROM customer) r""",
    ),
}
