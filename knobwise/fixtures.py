"""Trials on the given tables: line items stand for observations of a random sweep.

Knobs are levels of their columns, metrics are formulas over knobs and the workload
(a brand) with a little noise from md5, so that which metrics belong together, which
knobs matter and which workload a trial comes from is known.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.scalar import uniform

METRICS = ["pages_read", "bytes_read", "read_wait", "log_flush", "log_wait", "log_bytes", "rows_sorted", "cpu_ms", "net_bytes", "net_pkts", "junk1", "const_m", "junk_big"]
KEPT = ["pages_read", "log_flush", "rows_sorted", "net_bytes"]
NUMERIC_KNOBS = ["mem", "log", "disc", "tax", "line"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _base(spark: bool) -> list[str]:
    key = "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, cast(l_quantity as int)"
    return [
        f"md5({key}, cast(round(l_extendedprice * 100) as bigint), cast(l_shipdate as date))) AS trial_key",
        "l_returnflag AS dbms", "l_linestatus AS version", "n_regionkey AS hardware", "p_brand AS workload", "cast(substr(p_brand, 7) as int) AS b",
        "cast(l_shipdate as date) AS started", "cast(ceil(l_quantity / 10) as int) AS mem_l", "cast(ceil(l_extendedprice / 21000) as int) AS log_l",
        "cast(round(l_discount * 100) as int) AS disc_l", "cast(round(l_tax * 100) as int) AS tax_l", "l_linenumber AS line",
        "cast(substr(o_orderpriority, 1, 1) as int) AS flush", "o_orderstatus AS durable", f"{uniform(key + ')', spark)} AS u",
        "l_extendedprice AS price", "l_discount AS discount", "l_tax AS rate",
    ]


_KNOBS = [
    "*", "mem_l / 5.0 AS mem", "log_l / 5.0 AS log", "disc_l / 10.0 AS disc", "tax_l / 8.0 AS tax",
    "0.30 + 0.04 * ((7 * b) % 15) AS o", "1 + ((4 * b) % 7) / 7.0 AS g", "concat_ws('-', mem_l, log_l, disc_l) AS config",
    "7 * u - floor(7 * u) AS u7", "13 * u - floor(13 * u) AS u13", "17 * u - floor(17 * u) AS u17", "19 * u - floor(19 * u) AS u19", "23 * u - floor(23 * u) AS u23", "29 * u - floor(29 * u) AS u29",
]
_LATENT = ["*", "g * (0.2 + greatest(o - mem, 0)) AS io", "0.1 + abs(mem - log) AS wal", "g * (0.3 + disc) AS cpu"]
_METRICS = [
    "1000 * io * (1 + 0.02 * (u - 0.5)) AS pages_read", "16384 * 1000 * io * (1 + 0.02 * (u - 0.5)) AS bytes_read", "950 * io * (1 + 0.1 * (u7 - 0.5)) AS read_wait",
    "400 * wal * (1 + 0.02 * (u - 0.5)) AS log_flush", "8 * wal * (1 + 0.1 * (u13 - 0.5)) AS log_wait", "204800 * wal AS log_bytes",
    "70 * cpu * (1 + 0.02 * (u - 0.5)) AS rows_sorted", "3 * cpu * (1 + 0.1 * (u17 - 0.5)) AS cpu_ms", "50 * tax + 1 AS net_bytes", "5 * tax * (1 + 0.1 * (u19 - 0.5)) AS net_pkts",
    "u23 AS junk1", "7.0 AS const_m", "1000000000 * u29 AS junk_big",
    "1 + 8 * (mem - o) * (mem - o) + 4 * (mem - log) * (mem - log) + 20 * greatest(mem - 0.85, 0) + 0.6 * disc + 0.15 * flush + 0.2 * (u - 0.5) AS latency",
    "price * (1 - discount) * (1 + rate) AS charge",
]
#: Columns of a trial that are results of the last step.
_KEEP = ["trial_key", "dbms", "version", "hardware", "workload", "b", "started", "mem_l", "log_l", "disc_l", "tax_l", "line", "flush", "durable", "u", "price", "discount", "rate", "mem", "log", "disc", "tax", "o", "g", "config"]


def _double(exprs: list[str]) -> list[str]:
    """Expressions in double arithmetic: a literal with a point is a decimal in SQL, whose scale engines choose differently."""
    return [f"cast({re.sub(r'(?<![A-Za-z0-9_])([0-9]+[.][0-9]+)', r'\1e0', e.rpartition(' AS ')[0])} as double) AS {e.rpartition(' AS ')[2]}" for e in exprs]


_KNOBS = [e if e == "*" or "concat_ws" in e else _double([e])[0] for e in _KNOBS]
_LATENT = ["*", *_double(_LATENT[1:])]
_METRICS = _double(_METRICS)


def trials(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All trials: one per line item, with knobs, metrics and targets.

    Brand, supplier region and order priority come in by equi-joins; the dimension
    sides are left to the optimizer, which broadcasts those below its size limit.
    """
    t = lambda name: table(spark, sf_dir, name)
    joined = (
        t("lineitem")
        .join(t("part").select("p_partkey", "p_brand"), _on("l_partkey", "p_partkey"))
        .join(t("orders").select("o_orderkey", "o_orderpriority", "o_orderstatus"), _on("l_orderkey", "o_orderkey"))
        .join(t("supplier").select("s_suppkey", "s_nationkey"), _on("l_suppkey", "s_suppkey"))
        .join(t("nation").select("n_nationkey", "n_regionkey"), _on("s_nationkey", "n_nationkey"))
    )
    out = joined.selectExpr(*_base(True)).selectExpr(*_KNOBS).selectExpr(*_LATENT).selectExpr(*_KEEP, *_METRICS)
    return out.selectExpr("*", "1000 / latency AS throughput")


def _on(a: str, b: str) -> Column:
    return F.col(a) == F.col(b)


#: The same as a common table expression.
TRIALS = f"""
t0 AS (SELECT {", ".join(_base(False))}
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey),
t1 AS (SELECT {", ".join(_KNOBS)} FROM t0),
t2 AS (SELECT {", ".join(_LATENT)} FROM t1),
t3 AS (SELECT {", ".join(_KEEP)}, {", ".join(_METRICS)} FROM t2),
trials AS (SELECT *, 1000 / latency AS throughput FROM t3)"""
WITH_TRIALS = f"WITH {TRIALS}"


def long_metrics(df: DataFrame, keys: list[str], metrics: list[str]) -> DataFrame:
    """(keys, metric, value): one row per metric, by one narrow unpivot."""
    return df.unpivot(keys, metrics, "metric", "value")


def long_sql(keys: list[str], metrics: list[str], source: str = "trials") -> str:
    """A query for the same rows."""
    names = ", ".join(f"'{m}'" for m in metrics)
    return f"SELECT {', '.join(keys)}, unnest([{names}]) AS metric, unnest([{', '.join(metrics)}]) AS value FROM {source}"
