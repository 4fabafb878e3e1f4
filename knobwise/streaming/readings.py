"""Metric readings as a stream: periods, sessions, repeats, late rows, state per session."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..fixtures import table
from ..sources.configs import scratch

LATENESS = "10 minutes"


def readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events of a folder as a file stream with event time and watermark; the schema is given, never inferred."""
    schema = table(spark, sf_dir, "events").schema
    path = f"{sf_dir}/events.parquet"
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(path if _is_folder(spark, path) else sf_dir, **({} if _is_folder(spark, path) else {"pathGlobFilter": "events.parquet"}))
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", LATENESS)


def _is_folder(spark: SparkSession, path: str) -> bool:
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def collected(stream: DataFrame) -> DataFrame:
    """Run a stream over what is there in append mode, into files that all executors share; no row passes the driver."""
    spark = stream.sparkSession
    folder = f"{scratch(spark)}/out-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/checkpoint").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/rows")


def tumbling(df: DataFrame, duration: str, keys: list[str]) -> DataFrame:
    out = df.groupBy(F.window("ts", duration).alias("w"), *keys).agg(F.sum("value").alias("total"), F.count("*").alias("n"))
    return out.select(F.col("w.start").cast("string").alias("start_ts"), *keys, F.round("total", 4).alias("total"), "n")


def sliding(df: DataFrame, duration: str, slide: str) -> DataFrame:
    out = df.groupBy(F.window("ts", duration, slide).alias("w")).agg(F.sum("value").alias("total"), F.count("*").alias("n"))
    return out.select(F.col("w.start").cast("string").alias("start_ts"), F.round("total", 4).alias("total"), "n")


def sessions(df: DataFrame, gap: str) -> DataFrame:
    out = df.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return out.select("user_id", F.col("w.start").cast("string").alias("start_ts"), "n", F.round("total", 4).alias("total"))


def deduplicated(df: DataFrame) -> DataFrame:
    """Readings that arrive again within the watermark, dropped."""
    return df.dropDuplicatesWithinWatermark(["event_id"])


def best_per_session(df: DataFrame) -> DataFrame:
    """State per session: best value so far and the number of knobs that its time allows."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        best, first, n = state.get if state.exists else (float("inf"), None, 0)
        for b in batches:
            best = min(best, float(b["value"].min()))
            low = int(b["ts"].min().timestamp())
            first = low if first is None else min(first, low)
            n += len(b)
            last = int(b["ts"].max().timestamp())
        state.update((best, first, n))
        yield pd.DataFrame({"session": [key[0]], "best": [best], "knobs": [min(16, 4 + 2 * int((last - first) // 3600))], "n": [n]})

    return df.withColumn("session", F.col("user_id") % 5).groupBy("session").applyInPandasWithState(step, "session long, best double, knobs long, n long", "best double, first long, n long", "append", "NoTimeout")


#: Windows that the watermark has passed when the stream ends; the same condition in SQL.
_CLOSED = "ws + INTERVAL {w} <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE"

QUERIES = {
    "stream_tumbling": (
        lambda s, d: collected(tumbling(readings(s, d), "1 hour", ["event_type"])),
        f"WITH w AS (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS ws, event_type, value FROM events) SELECT strftime(ws, '%Y-%m-%d %H:%M:%S') AS start_ts, event_type, round(sum(value), 4) AS total, count(*) AS n FROM w WHERE {_CLOSED.format(w='1 HOUR')} GROUP BY ws, event_type",
    ),
    "stream_sliding": (
        lambda s, d: collected(sliding(readings(s, d), "2 hours", "1 hour")),
        f"WITH w AS (SELECT time_bucket(INTERVAL 1 HOUR, ts) - k * INTERVAL 1 HOUR AS ws, value FROM events, (VALUES (0), (1)) v(k)) SELECT strftime(ws, '%Y-%m-%d %H:%M:%S') AS start_ts, round(sum(value), 4) AS total, count(*) AS n FROM w WHERE {_CLOSED.format(w='2 HOUR')} GROUP BY ws",
    ),
    "stream_session": (
        lambda s, d: collected(sessions(readings(s, d), "6 hours")).select("user_id", "n", "total"),
        """WITH e AS (SELECT user_id, ts, value, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT user_id, ts, value, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e)
        SELECT user_id, count(*) AS n, round(sum(value), 4) AS total FROM g GROUP BY user_id, k HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE""",
    ),
    "stream_dedup": (
        lambda s, d: collected(deduplicated(readings(s, d).unionByName(readings(s, d)))).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")),
        "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1",
    ),
    "stream_static_join": (
        lambda s, d: collected(readings(s, d).join(F.broadcast(table(s, d, "nation")), F.col("user_id") % 25 == F.col("n_nationkey")).select("n_name", "value")).groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")),
        "SELECT n_name, count(*) AS n, round(sum(value), 4) AS total FROM events JOIN nation ON user_id % 25 = n_nationkey GROUP BY 1",
    ),
    "stream_session_state": (lambda s, d: collected(best_per_session(readings(s, d))), None),
}
