"""The rejected alternative to internal metrics: features of a workload's queries themselves, as a baseline mapper."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..workloads.olap import GROUPS, TABLES, TEXTS, run_text

NODES = ("Relation", "Join", "Aggregate", "Filter", "Sort", "Window", "GlobalLimit", "Project")


def logical_features(spark: SparkSession, sf_dir: str, text: str) -> dict[str, float]:
    """Counts of nodes in the optimised plan and of the tables and columns that it reads; nothing is run."""
    plan = run_text(spark, sf_dir, text)._jdf.queryExecution().optimizedPlan().toString()
    out = {f"node_{n}": float(len(re.findall(rf"\b{n}\b", plan))) for n in NODES}
    out |= {f"table_{t}": float(len(re.findall(rf"\b(?:FROM|JOIN) {t}\b", text))) for t in TABLES}
    return out | {"columns": float(len(set(re.findall(r"\b[a-z]{1,2}_[a-z]+(?=#)", plan)))), "writes": 0.0}


def nearest_group(features: DataFrame) -> DataFrame:
    """Per query the group whose mean features, without the query itself, are nearest."""
    per = features.groupBy("grp", "feature").agg(F.sum("value").alias("s"), F.count("*").alias("n"))
    pair = features.join(per.withColumnRenamed("grp", "other"), "feature").withColumn("own", (F.col("grp") == F.col("other")).cast("int"))
    mean = F.try_divide(F.col("s") - F.col("own") * F.col("value"), F.col("n") - F.col("own"))
    dist = pair.groupBy("query", "grp", "other").agg(F.sqrt(F.sum(F.pow(F.col("value") - mean, 2))).alias("d")).where("d is not null")
    return dist.groupBy("query", "grp").agg(F.min(F.struct(F.round("d", 9).alias("d"), "other")).alias("m")).select("query", "grp", F.col("m.other").alias("mapped"), F.col("m.d").alias("distance"))


def q_logical(spark, d):
    rows = [(f"tpch_q{q:02d}", g, k, v) for g, qs in GROUPS.items() for q in qs for k, v in logical_features(spark, d, TEXTS[f"tpch_q{q:02d}"]).items()]
    return nearest_group(spark.createDataFrame(rows, "query string, grp string, feature string, value double"))


QUERIES = {"logical_features_map": (q_logical, None)}
