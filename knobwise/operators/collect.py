"""Collection: roll-up of readings, periods, external metrics, the repository's inputs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import METRICS, TRIALS, WITH_TRIALS, long_metrics, long_sql, table, trials
from ..functions.scalar import uniform, uniform_col


def rollup_metrics(df: DataFrame, keys: list[str], metric: str, value: str) -> DataFrame:
    """Readings of one metric from all elements of a database, added up; partial sums leave each task."""
    return df.groupBy(*keys, metric).agg(F.sum(value).alias("total"), F.count("*").alias("readings"))


def prefix_metrics(df: DataFrame, element: str, metric: str, value: str) -> DataFrame:
    """The rejected alternative: an element's metrics under names of their own, which no other database shares."""
    return df.groupBy(F.concat_ws(".", F.col(element).cast("string"), F.col(metric)).alias("metric")).agg(F.sum(value).alias("total"))


def counter_delta(df: DataFrame, keys: list[str], order: str, counter: Column) -> DataFrame:
    """Value of a counter over a period: the last reading less the first, with resets added back.

    A reading below the one before means that the counter was reset: it counts whole.
    """
    w = Window.partitionBy(*keys).orderBy(order)
    prev = F.lag("__c").over(w)
    step = df.withColumn("__c", counter).withColumn("__d", F.when(prev.isNull(), 0.0).when(F.col("__c") >= prev, F.col("__c") - prev).otherwise(F.col("__c")))
    return step.groupBy(*keys).agg(F.sum("__d").alias("delta"), F.count("*").alias("readings"))


def observe_fixed(df: DataFrame, ts: str, duration: str, keys: list[str], value: str) -> DataFrame:
    """Tumbling observation periods."""
    out = df.groupBy(F.window(ts, duration).alias("w"), *keys).agg(F.sum(value).alias("total"), F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("start_ts"), *keys, "total", "n")


def observe_trace(df: DataFrame, ts: str, gap: str, keys: list[str]) -> DataFrame:
    """Periods of variable length: a replay runs until nothing follows for ``gap``; its duration is the target."""
    w = F.session_window(ts, gap)
    out = df.groupBy(*keys, w.alias("w")).agg(F.max(ts).alias("last_ts"), F.count("*").alias("n"))
    return out.select(*keys, F.col("w.start").alias("start_ts"), (F.unix_micros(F.col("last_ts").cast("timestamp")) - F.unix_micros(F.col("w.start").cast("timestamp"))).alias("micros"), "n")


def percentile_latency(df: DataFrame, keys: list[str], value: str, q: float = 0.99, exact: bool = True) -> DataFrame:
    """The q-quantile per group: exact, which keeps a group's distinct values, or a mergeable sketch for groups of any size."""
    how = F.percentile(value, q) if exact else F.percentile_approx(value, q, 10_000)
    return df.groupBy(*keys).agg(how.alias("latency"))


def random_sweep(spark: SparkSession, ranges: dict[str, tuple[float, float]], n: int, seed: int) -> DataFrame:
    """n configurations with every knob uniform in its range; a row depends on its number and the seed only."""
    cols = [(F.lit(lo) + (F.lit(hi) - F.lit(lo)) * uniform_col(seed, knob, F.col("id"))).alias(knob) for knob, (lo, hi) in ranges.items()]
    return spark.range(n).select("id", *cols)


def clamp(df: DataFrame, ranges: dict[str, tuple[float, float]]) -> DataFrame:
    """Settings forced into the range that the hardware allows."""
    return df.withColumns({k: F.least(F.greatest(F.col(k), F.lit(lo)), F.lit(hi)) for k, (lo, hi) in ranges.items()})


def collect_metrics(long: DataFrame, keys: list[str]) -> DataFrame:
    """Long rows back to one map per trial."""
    return long.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("metric", "value"))).alias("metrics"))


def catalogue(spark: SparkSession) -> DataFrame:
    """Knobs of the stand-in system: kind, range, default, whether it may be tuned, weight in memory."""
    rows = [
        ("mem", "numeric", 0.2, 1.0, "0.2", True, 1.0), ("log", "numeric", 0.2, 1.0, "0.2", True, 0.6), ("disc", "numeric", 0.0, 1.0, "1.0", True, 0.0),
        ("tax", "numeric", 0.0, 1.0, "0.0", True, 0.0), ("line", "integer", 1.0, 7.0, "1", True, 0.0), ("flush", "categorical", None, None, "5", True, 0.0),
        ("durable", "categorical", None, None, "O", False, 0.0),
    ]
    return spark.createDataFrame(rows, "knob string, kind string, lo double, hi double, preset string, tunable boolean, mem_weight double")


CATALOGUE_SQL = """(VALUES ('mem','numeric',0.2,1.0,'0.2',true,1.0),('log','numeric',0.2,1.0,'0.2',true,0.6),('disc','numeric',0.0,1.0,'1.0',true,0.0),('tax','numeric',0.0,1.0,'0.0',true,0.0),
('line','integer',1.0,7.0,'1',true,0.0),('flush','categorical',NULL,NULL,'5',true,0.0),('durable','categorical',NULL,NULL,'O',false,0.0)) AS k(knob, kind, lo, hi, preset, tunable, mem_weight)"""


def tunable(knobs: DataFrame, forbidden: list[str]) -> DataFrame:
    """Knobs that may be tuned: not marked as fixed, and not on the list of the one who runs the system."""
    banned = knobs.sparkSession.createDataFrame([(k,) for k in forbidden], "knob string")
    return knobs.where("tunable").join(F.broadcast(banned), "knob", "left_anti")  # a short list by its nature


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events")


RANGES = {"mem": (0.2, 1.0), "log": (0.2, 1.0), "disc": (0.0, 1.0), "tax": (0.0, 1.0)}
_SWEEP = ", ".join(f"round({lo} + ({hi} - {lo}) * {uniform(f"concat_ws('|', 11, '{k}', i)", False)}, 6) AS {k}" for k, (lo, hi) in RANGES.items())


def q_metric_rollup(spark, d):
    ev = _events(spark, d).withColumn("session", F.col("user_id") % 5)
    return rollup_metrics(ev, ["session"], "event_type", "value").select("session", "event_type", F.round("total", 4).alias("total"), "readings")


def q_counter_delta(spark, d):
    ev = _events(spark, d).withColumn("k", F.get_json_object("props", "$.k").cast("double"))
    return counter_delta(ev, ["user_id"], "ts", F.col("k"))


def q_metrics_long(spark, d):
    long = long_metrics(trials(spark, d), ["dbms", "version", "trial_key"], METRICS)
    return long.groupBy("dbms", "version", "metric").agg(F.count("*").alias("n"), F.round(F.avg("value"), 3).alias("mean"), F.round(F.max("value"), 3).alias("most"))


def q_metrics_map(spark, d):
    long = long_metrics(trials(spark, d).groupBy("workload", "dbms").agg(*[F.avg(m).alias(m) for m in METRICS]), ["workload", "dbms"], METRICS)
    got = collect_metrics(long, ["workload", "dbms"])
    return got.select("workload", "dbms", F.size("metrics").alias("n"), F.round(F.element_at("metrics", "pages_read"), 4).alias("pages_read"), F.round(F.element_at("metrics", "net_bytes"), 4).alias("net_bytes"))


def q_holdout(spark, d):
    """A workload left out of the repository: none of its trials, nor of those with its mixture (same optimum)."""
    t = trials(spark, d)
    out = t.where("workload = 'Brand#7'").select("o").distinct()
    return t.join(out, "o", "left_anti").groupBy("workload").agg(F.count("*").alias("n"), F.round(F.avg("latency"), 5).alias("latency"))


QUERIES = {
    "metric_rollup": (q_metric_rollup, "SELECT user_id % 5 AS session, event_type, round(sum(value), 4) AS total, count(*) AS readings FROM events GROUP BY 1, 2"),
    "metric_prefixed": (
        lambda s, d: prefix_metrics(_events(s, d), "user_id", "event_type", "value").select("metric", F.round("total", 4).alias("total")),
        "SELECT concat_ws('.', user_id, event_type) AS metric, round(sum(value), 4) AS total FROM events GROUP BY 1",
    ),
    "counter_delta": (
        q_counter_delta,
        """WITH e AS (SELECT user_id, ts, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k FROM events), s AS (SELECT user_id, k, lag(k) OVER (PARTITION BY user_id ORDER BY ts) AS p FROM e)
        SELECT user_id, sum(CASE WHEN p IS NULL THEN 0.0 WHEN k >= p THEN k - p ELSE k END) AS delta, count(*) AS readings FROM s GROUP BY 1""",
    ),
    "observe_fixed": (
        lambda s, d: observe_fixed(_events(s, d), "ts", "5 minutes", ["event_type"], "value").select(F.col("start_ts").cast("string").alias("start_ts"), "event_type", F.round("total", 4).alias("total"), "n"),
        "SELECT strftime(time_bucket(INTERVAL 5 MINUTE, ts), '%Y-%m-%d %H:%M:%S') AS start_ts, event_type, round(sum(value), 4) AS total, count(*) AS n FROM events GROUP BY 1, 2",
    ),
    "observe_trace": (
        lambda s, d: observe_trace(_events(s, d), "ts", "6 hours", ["user_id"]).select("user_id", "micros", "n"),
        """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        g AS (SELECT user_id, ts, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e)
        SELECT user_id, epoch_us(max(ts)) - epoch_us(min(ts)) AS micros, count(*) AS n FROM g GROUP BY user_id, k""",
    ),
    "p99_latency": (
        lambda s, d: percentile_latency(_events(s, d), ["event_type"], "value").select("event_type", F.round("latency", 4).alias("latency")),
        "SELECT event_type, round(quantile_cont(value, 0.99), 4) AS latency FROM events GROUP BY 1",
    ),
    "throughput": (
        lambda s, d: _events(s, d).groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.round(F.count("*") / 86400.0, 8).alias("per_second")),
        "SELECT strftime(ts, '%Y-%m-%d') AS day, round(count(*) / 86400.0, 8) AS per_second FROM events GROUP BY 1",
    ),
    "total_time": (
        lambda s, d: _events(s, d).groupBy((F.col("user_id") % 5).alias("session")).agg(F.round(F.sum("value"), 4).alias("total_ms")),
        "SELECT user_id % 5 AS session, round(sum(value), 4) AS total_ms FROM events GROUP BY 1",
    ),
    "metrics_long": (
        q_metrics_long,
        f"{WITH_TRIALS}, x AS ({long_sql(['dbms', 'version'], METRICS)}) SELECT dbms, version, metric, count(*) AS n, round(avg(value), 3) AS mean, round(max(value), 3) AS most FROM x GROUP BY 1, 2, 3",
    ),
    "metrics_map": (
        q_metrics_map,
        f"{WITH_TRIALS} SELECT workload, dbms, 13 AS n, round(avg(pages_read), 4) AS pages_read, round(avg(net_bytes), 4) AS net_bytes FROM trials GROUP BY 1, 2",
    ),
    "random_sweep": (
        lambda s, d: random_sweep(s, RANGES, 5000, 11).select("id", *[F.round(k, 6).alias(k) for k in RANGES]),
        f"SELECT i AS id, {_SWEEP} FROM range(5000) AS r(i)",
    ),
    "clamp_ranges": (
        lambda s, d: clamp(trials(s, d), {"mem": (0.3, 0.9), "log": (0.25, 0.8)}).groupBy("workload", F.round("mem", 6).alias("mem"), F.round("log", 6).alias("log")).agg(F.count("*").alias("n"), F.round(F.avg("latency"), 5).alias("latency")),
        f"{WITH_TRIALS} SELECT workload, round(least(greatest(mem, 0.3), 0.9), 6)::DOUBLE AS mem, round(least(greatest(log, 0.25), 0.8), 6)::DOUBLE AS log, count(*) AS n, round(avg(latency), 5) AS latency FROM trials GROUP BY 1, 2, 3",
    ),
    "tunable_knobs": (lambda s, d: tunable(catalogue(s), ["line"]).select("knob", "kind"), f"SELECT knob, kind FROM {CATALOGUE_SQL} WHERE tunable AND knob <> 'line'"),
    "holdout_repo": (
        q_holdout,
        f"{WITH_TRIALS} SELECT workload, count(*) AS n, round(avg(latency), 5) AS latency FROM trials WHERE o NOT IN (SELECT o FROM trials WHERE workload = 'Brand#7') GROUP BY 1",
    ),
    "trials_repository": (
        lambda s, d: trials(s, d).groupBy("dbms", "version", "hardware", "workload").agg(F.count("*").alias("n"), F.countDistinct("config").alias("configs"), F.round(F.avg("latency"), 5).alias("latency"), F.round(F.avg("throughput"), 3).alias("throughput")),
        f"{WITH_TRIALS} SELECT dbms, version, hardware, workload, count(*) AS n, count(DISTINCT config) AS configs, round(avg(latency), 5) AS latency, round(avg(throughput), 3) AS throughput FROM trials GROUP BY 1, 2, 3, 4",
    ),
}
