"""Measures of tuning: trajectories, improvements, times, and how settings carry over between workloads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import KEPT, NUMERIC_KNOBS, TRIALS, WITH_TRIALS, long_metrics, long_sql, table, trials
from .baselines import METRIC_RULES, metric_advisor


def best_so_far(df: DataFrame, session: list[str], order: list[str], value: str) -> DataFrame:
    """The trajectory of a session: its best value up to each period."""
    w = Window.partitionBy(*session).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumn("best", F.min(value).over(w))


def improvement(df: DataFrame, baseline: str) -> DataFrame:
    """Of rows (group, method, value, smaller is better): percent by which each method is better than the baseline."""
    base = df.where(F.col("method") == baseline).select("group", F.col("value").alias("base"))
    return df.join(base, "group").withColumn("percent", F.try_divide(F.col("base") - F.col("value"), F.col("base")) * 100)


def time_to_target(trajectory: DataFrame, session: list[str], minutes: str, within: float) -> DataFrame:
    """First time at which a session's best is within a share of its final best; always reached, at the latest at its end."""
    final = Window.partitionBy(*session)
    near = trajectory.withColumn("final", F.min("best").over(final)).where(F.col("best") <= F.col("final") * (1 + within))
    return near.groupBy(*session).agg(F.min(minutes).alias("minutes"), F.min("final").alias("final"))


def expert_share(df: DataFrame) -> DataFrame:
    """Share of the expert's performance that each method reaches (value: larger is better)."""
    e = df.where("method = 'expert'").select("group", F.col("value").alias("expert"))
    return df.join(e, "group").withColumn("share", F.try_divide("value", "expert"))


def time_breakdown(df: DataFrame, kinds: list[str]) -> DataFrame:
    """Average seconds of the parts of a period, one column per part."""
    return df.groupBy("system").pivot("part", kinds).agg(F.avg("seconds"))


def nonreusable(df: DataFrame) -> DataFrame:
    """Best configuration of each workload, run on each other one: its latency relative to that workload's own best."""
    cells = df.groupBy("workload", "config").agg(F.avg("latency").alias("latency"))
    best = cells.groupBy("workload").agg(F.min(F.struct(F.round("latency", 9).alias("latency"), "config")).alias("b")).select(F.col("workload").alias("tuned_for"), "b.config", F.col("b.latency").alias("own"))
    run = cells.join(best.select("tuned_for", "config"), "config")
    return run.join(best.select(F.col("tuned_for").alias("workload"), "own"), "workload").withColumn("ratio", F.col("latency") / F.col("own"))


#: Made-up results of methods on two groups, for measures that read a table of results; plans/experiments.py measures real ones.
RESULTS = [("A", "default", 400.0), ("A", "tuner", 60.0), ("A", "expert", 58.0), ("A", "script", 150.0), ("A", "preset", 140.0), ("B", "default", 90.0), ("B", "tuner", 30.0), ("B", "expert", 31.0), ("B", "script", 31.5), ("B", "preset", 33.0)]
_RES = 'r("group", method, value) AS (VALUES ' + ", ".join(map(str, RESULTS)) + ")"
#: Stand-ins for seconds of the parts of a period of three systems, mapping and generation from the middle of reported ranges; period_split measures real ones.
PARTS = [("A", "execution", 300.0), ("A", "reload", 62.0), ("A", "mapping", 35.0), ("A", "generation", 10.0), ("B", "execution", 300.0), ("B", "reload", 180.0), ("B", "mapping", 35.0), ("B", "generation", 10.0), ("C", "execution", 5.0), ("C", "reload", 390.0), ("C", "mapping", 35.0), ("C", "generation", 10.0)]
#: Numbers of knobs, as ratios to the first release that is shown, fifteen years apart.
RELEASES = [("OLTP-B", 2001, 1.0), ("OLTP-B", 2016, 3.0), ("OLTP-A", 2001, 1.0), ("OLTP-A", 2016, 6.0)]
#: Fixed value: minutes of a period.
PERIOD = 5.0


def _sessions(spark, d):
    t = trials(spark, d).withColumn("seq", F.row_number().over(Window.partitionBy("dbms", "version", "workload").orderBy("started", "trial_key")))
    return best_so_far(t.select("dbms", "version", "workload", "seq", "latency"), ["dbms", "version", "workload"], ["seq"], "latency")


def q_effort(spark, d):
    """Per system, what ways to tune cost on all its workloads: trials of the sweep until within 5 % of its best, and rules of the metric script that speak, a period each."""
    sweep = time_to_target(_sessions(spark, d), ["dbms", "version", "workload"], "seq", 0.05).groupBy("dbms").agg(F.sum("minutes").cast("long").alias("rounds"), F.lit(len(NUMERIC_KNOBS)).cast("long").alias("knobs"))
    keys = ["dbms", "version", "workload"]
    seen = long_metrics(trials(spark, d), keys, KEPT).groupBy(*keys, "metric").agg(F.avg("value").alias("value"))
    script = metric_advisor(seen, METRIC_RULES, keys).groupBy("dbms").agg(F.count("*").alias("rounds"), F.countDistinct("knob").alias("knobs"))
    both = sweep.withColumn("method", F.lit("sweep")).unionByName(script.withColumn("method", F.lit("metric script")))
    return both.select("method", F.col("dbms").alias("system"), (F.col("rounds") * PERIOD).alias("minutes"), "rounds", "knobs")


def _res(spark):
    return spark.createDataFrame(RESULTS, "group string, method string, value double")


_BSF = f"WITH {TRIALS}, q AS (SELECT dbms, version, workload, latency, row_number() OVER (PARTITION BY dbms, version, workload ORDER BY started, trial_key) AS seq FROM trials), b AS (SELECT *, min(latency) OVER (PARTITION BY dbms, version, workload ORDER BY seq ROWS UNBOUNDED PRECEDING) AS best FROM q)"

QUERIES = {
    "best_so_far": (lambda s, d: _sessions(s, d).select("dbms", "version", "workload", "seq", F.round("best", 6).alias("best")), f"{_BSF} SELECT dbms, version, workload, CAST(seq AS INT) AS seq, round(best, 6) AS best FROM b"),
    "time_to_target": (
        lambda s, d: time_to_target(_sessions(s, d), ["dbms", "version", "workload"], "seq", 0.05).withColumnsRenamed({"minutes": "periods"}).withColumn("final", F.round("final", 6)),
        f"{_BSF}, f AS (SELECT *, min(best) OVER (PARTITION BY dbms, version, workload) AS final FROM b) SELECT dbms, version, workload, CAST(min(seq) AS INT) AS periods, round(min(final), 6) AS final FROM f WHERE best <= final * 1.05 GROUP BY 1, 2, 3",
    ),
    "improvement_pct": (lambda s, d: improvement(_res(s), "default").select("group", "method", F.round("percent", 6).alias("percent")), f"WITH {_RES} SELECT r.\"group\", r.method, round((b.value - r.value) / b.value * 100, 6)::DOUBLE AS percent FROM r JOIN r b ON b.\"group\" = r.\"group\" AND b.method = 'default'"),
    "expert_share": (lambda s, d: expert_share(_res(s)).select("group", "method", F.round("share", 6).alias("share")), f"WITH {_RES} SELECT r.\"group\", r.method, round(r.value::DOUBLE / e.value, 6) AS share FROM r JOIN r e ON e.\"group\" = r.\"group\" AND e.method = 'expert'"),
    "time_breakdown": (
        lambda s, d: time_breakdown(s.createDataFrame(PARTS, "system string, part string, seconds double"), ["execution", "reload", "mapping", "generation"]),
        "SELECT system, " + ", ".join(f"avg(CASE WHEN part = '{p}' THEN seconds END)::DOUBLE AS {p}" for p in ("execution", "reload", "mapping", "generation")) + " FROM (VALUES " + ", ".join(map(str, PARTS)) + ") t(system, part, seconds) GROUP BY 1",
    ),
    "nonreusable_matrix": (
        lambda s, d: nonreusable(trials(s, d)).select("tuned_for", "workload", F.round("ratio", 5).alias("ratio")),
        f"""WITH {TRIALS}, c AS (SELECT workload, config, avg(latency) AS latency FROM trials GROUP BY 1, 2), b AS (SELECT workload AS tuned_for, config, round(latency, 9) AS own FROM c QUALIFY row_number() OVER (PARTITION BY workload ORDER BY round(latency, 9), config) = 1)
        SELECT x.tuned_for, c.workload, round(c.latency / o.own, 5) AS ratio FROM c JOIN b x USING (config) JOIN b o ON o.tuned_for = c.workload""",
    ),
    "knob_surface": (lambda s, d: trials(s, d).groupBy("mem_l", "log_l").agg(F.round(F.avg("latency"), 5).alias("latency"), F.count("*").alias("n")), f"{WITH_TRIALS} SELECT mem_l, log_l, round(avg(latency), 5) AS latency, count(*) AS n FROM trials GROUP BY 1, 2"),
    "knob_response": (lambda s, d: trials(s, d).groupBy("workload", "mem_l").agg(F.round(F.avg("latency"), 5).alias("latency")), f"{WITH_TRIALS} SELECT workload, mem_l, round(avg(latency), 5) AS latency FROM trials GROUP BY 1, 2"),
    "knobs_per_release": (
        lambda s, d: s.createDataFrame(RELEASES, "system string, year int, ratio double").groupBy("system").agg(F.round(F.max("ratio") / F.min("ratio"), 4).alias("growth"), (F.max("year") - F.min("year")).alias("years")),
        "SELECT system, round(max(ratio) / min(ratio), 4)::DOUBLE AS growth, CAST(max(year) - min(year) AS INT) AS years FROM (VALUES " + ", ".join(map(str, RELEASES)) + ") t(system, year, ratio) GROUP BY 1",
    ),
    "advisor_effort": (
        q_effort,
        f"""{_BSF}, f AS (SELECT *, min(best) OVER (PARTITION BY dbms, version, workload) AS final FROM b), w AS (SELECT dbms, min(seq) AS rounds FROM f WHERE best <= final * 1.05 GROUP BY dbms, version, workload),
        l AS ({long_sql(['dbms', 'version', 'workload'], KEPT)}), m AS (SELECT dbms, version, workload, metric, avg(value) AS value FROM l GROUP BY 1, 2, 3, 4), s AS (SELECT dbms, knob FROM m JOIN (VALUES {", ".join(map(str, METRIC_RULES))}) r(metric, bound, knob, factor) USING (metric) WHERE value > bound),
        e AS (SELECT 'sweep' AS method, dbms AS system, CAST(sum(rounds) AS BIGINT) AS rounds, CAST({len(NUMERIC_KNOBS)} AS BIGINT) AS knobs FROM w GROUP BY dbms UNION ALL SELECT 'metric script', dbms, count(*), count(DISTINCT knob) FROM s GROUP BY dbms)
        SELECT method, system, CAST(rounds * {PERIOD} AS DOUBLE) AS minutes, rounds, knobs FROM e""",
    ),
    "conversation_best": (
        lambda s, d: best_so_far(table(s, d, "conversations").withColumn("value", F.coalesce(F.length("text"), F.lit(0))), ["conv_id"], ["turn", "role"], "value").groupBy("conv_id").agg(F.min("best").alias("best"), F.count("*").alias("turns")),
        "SELECT conv_id, CAST(min(coalesce(length(text), 0)) AS INT) AS best, count(*) AS turns FROM conversations GROUP BY 1",
    ),
}
