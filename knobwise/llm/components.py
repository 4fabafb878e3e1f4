"""Connected components of an edge table, for any graph size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage, unstage


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, comp): comp is the smallest node reachable over the edges (a, b); loops and repeated edges are allowed.

    Alternates two contractions until nothing changes: every node hands its greater
    neighbours to its smallest neighbour, then its smaller ones. What it keeps is a
    forest of stars in the end. A node with very many neighbours is a hot key of a
    join between written tables, which adaptive execution splits; no list of
    neighbours is ever built. A table is deleted as soon as the next one is written. Only two numbers per round reach the driver.
    """
    now = stage(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "stars")
    seen = None
    while True:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        wide = stage(both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct(), "stars")
        unstage(now)
        least = wide.groupBy("u").agg(F.min("v").alias("m"))
        now = stage(wide.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "stars")
        unstage(wide)
        state = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if state == seen:
            return now.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct())
        seen = state
