"""Key-value workload on one table: six operations on keys of a skewed stream, fifteen mixtures.

An operation type is one batch over its keys. Inserts, updates and deletes produce
the new table (copy on write), as files in a lake do.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import table
from ..functions.scalar import uniform, uniform_col

OPS = ("read", "scan", "insert", "update", "delete", "rmw")
#: Percent of reads, scans, inserts, updates, deletes and read-modify-writes in each mixture.
MIXES = [
    (100, 0, 0, 0, 0, 0), (95, 0, 0, 5, 0, 0), (80, 0, 0, 20, 0, 0), (50, 0, 0, 50, 0, 0), (20, 0, 0, 80, 0, 0), (0, 0, 0, 100, 0, 0), (95, 0, 5, 0, 0, 0), (50, 0, 50, 0, 0, 0),
    (0, 95, 5, 0, 0, 0), (50, 50, 0, 0, 0, 0), (50, 0, 0, 0, 0, 50), (0, 0, 0, 0, 0, 100), (70, 10, 10, 5, 5, 0), (40, 20, 10, 10, 10, 10), (0, 0, 50, 0, 50, 0),
]
N_OPS, THETA, SCAN = 20_000, 0.5, 50


def key_stream(spark: SparkSession, n_ops: int, n_keys: int, theta: float = THETA, seed: int = 1) -> DataFrame:
    """(op_id, key): low keys come most often; theta from 0 (uniform) towards 1."""
    u = uniform_col(seed, F.col("id"))
    return spark.range(n_ops).select(F.col("id").alias("op_id"), F.floor(F.lit(n_keys) * F.pow(u, F.lit(1 / (1 - theta)))).cast("bigint").alias("key"))


def operations(spark: SparkSession, keys: DataFrame, mixes: list[tuple[int, ...]], seed: int = 2) -> DataFrame:
    """(mix, op, op_id, key): every mixture's operations, by cumulative shares of a second uniform number."""
    rows = []
    for m, shares in enumerate(mixes, 1):
        low = 0.0
        for op, s in zip(OPS, shares, strict=True):
            if s:
                rows.append((m, op, low / 100, (low + s) / 100))
            low += s
    shares = spark.createDataFrame(rows, "mix int, op string, lo double, hi double")
    drawn = keys.withColumn("u", uniform_col(seed, F.col("op_id")))
    return drawn.join(F.broadcast(shares), (F.col("u") >= F.col("lo")) & (F.col("u") < F.col("hi"))).select("mix", "op", "op_id", "key")


def rows_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table: one row per order key, with ten attributes."""
    rows = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("key"), F.col("o_custkey").alias("f1"), F.col("o_totalprice").alias("f2"), F.col("o_orderpriority").alias("f3"), F.col("o_orderstatus").alias("f4"), F.col("o_orderdate").alias("f5"))
    return with_derived(rows)


def with_derived(rows: DataFrame) -> DataFrame:
    """The last five of the ten attributes, from the first five and the key."""
    return rows.withColumns({"f6": F.year("f5"), "f7": F.month("f5"), "f8": F.col("key") % 100, "f9": F.concat(F.lit("row "), F.col("key").cast("string")), "f10": F.round(F.col("f2") / 1000).cast("bigint")})


def read(rows: DataFrame, keys: DataFrame) -> DataFrame:
    return keys.join(rows, "key")


def scan(rows: DataFrame, keys: DataFrame, length: int = SCAN) -> DataFrame:
    """Rows of [key, key + length): both sides in cells of that length, so that a range is two equal keys and a residual."""
    cell = keys.withColumn("cell", F.explode(F.array(F.floor(F.col("key") / length), F.floor(F.col("key") / length) + 1))).withColumnRenamed("key", "first")
    return rows.withColumn("cell", F.floor(F.col("key") / length)).join(cell, "cell").where((F.col("key") >= F.col("first")) & (F.col("key") < F.col("first") + length)).drop("cell")


def insert(rows: DataFrame, new: DataFrame) -> DataFrame:
    return rows.unionByName(new.join(rows, "key", "left_anti"))


def update(rows: DataFrame, changes: DataFrame) -> DataFrame:
    """changes: one row per key with its new f2."""
    c = changes.select("key", F.col("f2").alias("__new"))
    return rows.join(c, "key", "left").withColumn("f2", F.coalesce("__new", "f2")).drop("__new")


def delete(rows: DataFrame, keys: DataFrame) -> DataFrame:
    return rows.join(keys.select("key").distinct(), "key", "left_anti")


def read_modify_write(rows: DataFrame, keys: DataFrame) -> DataFrame:
    """Every operation on a key adds one to its f2; many of one key add up."""
    n = keys.groupBy("key").agg(F.count("*").alias("__n"))
    return rows.join(n, "key", "left").withColumn("f2", F.col("f2") + F.coalesce("__n", F.lit(0))).drop("__n")


def _n(spark, d):
    return rows_table(spark, d).agg(F.max("key") + 1).first()[0]


def _keys(spark, d):
    return key_stream(spark, N_OPS, _n(spark, d))


def _sum(df):
    return df.agg(F.count("*").alias("n"), F.sum(F.col("f2").cast("decimal(18,2)")).cast("double").alias("total"), F.sum("key").alias("keys"))


_K = f"""WITH t AS (SELECT o_orderkey AS key, o_custkey AS f1, o_totalprice AS f2 FROM orders), n AS (SELECT max(key) + 1 AS n FROM t),
k AS (SELECT i AS op_id, CAST(floor(n * power({uniform("concat_ws('|', 1, i)", False)}, {1 / (1 - THETA)})) AS BIGINT) AS key FROM range({N_OPS}) r(i), n),
dk AS (SELECT DISTINCT key FROM k)"""
_SUM = "count(*) AS n, CAST(sum(CAST(f2 AS DECIMAL(18,2))) AS DOUBLE) AS total, CAST(sum(key) AS BIGINT) AS keys"


def _mix_sql() -> str:
    rows = []
    for m, shares in enumerate(MIXES, 1):
        low = 0
        for op, s in zip(OPS, shares, strict=True):
            if s:
                rows.append(f"({m}, '{op}', {low} / 100.0, {low + s} / 100.0)")
            low += s
    return f"{_K}, s(mix, op, lo, hi) AS (VALUES {', '.join(rows)}), o AS (SELECT k.*, {uniform("concat_ws('|', 2, op_id)", False)} AS u FROM k) SELECT CAST(mix AS INT) AS mix, op, count(*) AS n, count(DISTINCT key) AS keys FROM o JOIN s ON u >= lo AND u < hi GROUP BY 1, 2"


def _new(spark, d):
    n = _n(spark, d)
    return _keys(spark, d).select((F.col("key") + F.lit(n // 2)).alias("key")).distinct().select("key", F.lit(0).cast("bigint").alias("f1"), (F.col("key") % 100).cast("double").alias("f2"), F.lit("new").alias("f3"), F.lit("O").alias("f4"), F.lit(None).cast("timestamp_ntz").alias("f5")).transform(with_derived)


def run_mix(rows: DataFrame, ops: DataFrame) -> list[tuple[str, int, float]]:
    """Executes one mixture's (op, op_id, key): one batch for each type of operation, as (op, operations, seconds)."""
    n = ops.sparkSession.createDataFrame([(op,) for op in OPS], "op string").join(ops.groupBy("op").count(), "op").collect()  # six rows at the most
    out = []
    for op, count in sorted((r["op"], r["count"]) for r in n):
        keys = ops.where(F.col("op") == op).select("op_id", "key")
        fresh = keys.select((F.col("key") + 1_000_000_000).alias("key")).distinct().withColumns({"f1": F.lit(0).cast("bigint"), "f2": F.lit(0.0), "f3": F.lit("new"), "f4": F.lit("O"), "f5": F.lit(None).cast("timestamp_ntz")})
        changes = keys.groupBy("key").agg((F.max("op_id") / 10).alias("f2"))
        begin = time.perf_counter()
        done = {
            "read": lambda: read(rows, keys), "scan": lambda: scan(rows, keys), "insert": lambda: insert(rows, with_derived(fresh)),  # noqa: B023
            "update": lambda: update(rows, changes), "delete": lambda: delete(rows, keys), "rmw": lambda: read_modify_write(rows, keys),  # noqa: B023
        }[op]()
        done.write.format("noop").mode("overwrite").save()
        out.append((op, count, time.perf_counter() - begin))
    return out


def mix_measures(batches: DataFrame) -> DataFrame:
    """(mix, ops, throughput, p99) of (mix, op, n, seconds): operations a second, and the time that 99 of 100 operations wait for their batch at the most."""
    upto = Window.partitionBy("mix").orderBy("seconds", "op")
    share = F.sum("n").over(upto) / F.sum("n").over(Window.partitionBy("mix"))
    ranked = batches.withColumn("share", share)
    return ranked.groupBy("mix").agg(F.sum("n").alias("ops"), (F.sum("n") / F.sum("seconds")).alias("throughput"), F.min(F.when(F.col("share") >= 0.99, F.col("seconds"))).alias("p99"))


def q_run(spark, d):
    """All mixtures executed; times differ from run to run."""
    rows, ops = rows_table(spark, d), operations(spark, _keys(spark, d), MIXES)
    done = [(m, op, n, s) for m in range(1, len(MIXES) + 1) for op, n, s in run_mix(rows, ops.where(F.col("mix") == m))]
    return mix_measures(spark.createDataFrame(done, "mix int, op string, n long, seconds double"))


QUERIES = {
    "ycsb_run": (q_run, None),
    "zipf_keys": (
        lambda s, d: _keys(s, d).groupBy("key").agg(F.count("*").alias("n")),
        f"{_K} SELECT key, count(*) AS n FROM k GROUP BY 1",
    ),
    "ycsb_read": (lambda s, d: _sum(read(rows_table(s, d), _keys(s, d))), f"{_K} SELECT {_SUM} FROM k JOIN t USING (key)"),
    "ycsb_scan": (lambda s, d: _sum(scan(rows_table(s, d), _keys(s, d))), f"{_K} SELECT count(*) AS n, CAST(sum(CAST(f2 AS DECIMAL(18,2))) AS DOUBLE) AS total, CAST(sum(t.key) AS BIGINT) AS keys FROM k JOIN t ON t.key >= k.key AND t.key < k.key + {SCAN}"),
    "ycsb_insert": (lambda s, d: _sum(insert(rows_table(s, d), _new(s, d))), f"{_K}, a AS (SELECT DISTINCT key + n // 2 AS key FROM k, n), u AS (SELECT key, f2 FROM t UNION ALL SELECT key, (key % 100)::DOUBLE FROM a WHERE key NOT IN (SELECT key FROM t)) SELECT {_SUM} FROM u"),
    "ycsb_update": (
        lambda s, d: _sum(update(rows_table(s, d), _keys(s, d).groupBy("key").agg((F.max("op_id") / 10).alias("f2")))),
        f"{_K}, c AS (SELECT key, max(op_id) / 10.0 AS f2 FROM k GROUP BY 1), u AS (SELECT t.key, coalesce(c.f2::DOUBLE, t.f2) AS f2 FROM t LEFT JOIN c USING (key)) SELECT {_SUM} FROM u",
    ),
    "ycsb_delete": (lambda s, d: _sum(delete(rows_table(s, d), _keys(s, d))), f"{_K} SELECT {_SUM} FROM t WHERE key NOT IN (SELECT key FROM dk)"),
    "ycsb_rmw": (lambda s, d: _sum(read_modify_write(rows_table(s, d), _keys(s, d))), f"{_K}, c AS (SELECT key, count(*) AS c FROM k GROUP BY 1), u AS (SELECT t.key, f2 + coalesce(c, 0) AS f2 FROM t LEFT JOIN c USING (key)) SELECT {_SUM} FROM u"),
    "ycsb_mix": (lambda s, d: operations(s, _keys(s, d), MIXES).groupBy("mix", "op").agg(F.count("*").alias("n"), F.countDistinct("key").alias("keys")), _mix_sql()),
}
