"""Mixing sources to target weights by capped water-filling.

Each source gets a share of the budget by weight; a source that would be repeated
more than ``max_epochs`` times is clamped, and what is left over is shared again
among the others in proportion to their weights until nobody is above its cap.
Whole repetitions take every row, the fractional one takes rows in a seeded order
up to the fraction of the source's size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import SPACES, cut, row_hash, running_totals, table

#: Weights of the sources of ``documents`` in code-point order, repeating.
WEIGHTS = (3, 1, 2)


def word_count(col: Column) -> Column:
    """Number of runs of characters other than space and U+0009 to U+000D; null 0."""
    text = F.translate(F.coalesce(col, F.lit("")), SPACES, " " * len(SPACES))
    return F.size(F.filter(F.split(text, " "), lambda w: w != "")).cast("long")


def water_fill(sources: DataFrame, budget: Column, max_epochs: float) -> DataFrame:
    """``sources`` (one row each with size and weight) with the column target.

    Sums of the sources still open are the only values that reach the driver: each
    round clamps every source whose share is above its cap, in one aggregate over
    the table. A source of weight or size 0, or null, gets target 0. If all caps
    together are below the budget, every source with weight ends at its cap.
    """
    cap = (F.coalesce("size", F.lit(0)) * F.lit(float(max_epochs))).cast("double")
    w = F.greatest(F.coalesce(F.col("weight").cast("double"), F.lit(0.0)), F.lit(0.0))
    held = cut(sources.withColumns({"__cap": cap, "__w": F.when(cap > 0, w).otherwise(0.0)}))
    budget_value = held.agg(budget.cast("double").alias("b")).first()["b"] or 0.0
    level = 0.0
    while True:
        # a share only grows from round to round, so who was clamped stays clamped
        full = F.col("__w") * F.lit(level) >= F.col("__cap")
        row = held.where("__w > 0").agg(
            F.sum(F.when(full, F.col("__cap"))).alias("clamped"), F.sum(F.when(~full, F.col("__w"))).alias("open")
        ).first()
        if not row["open"]:
            break
        new = max(0.0, budget_value - (row["clamped"] or 0.0)) / row["open"]
        if new <= level * (1 + 1e-12):
            break
        level = new
    return held.withColumn("target", F.least(F.col("__cap"), F.col("__w") * F.lit(level))).drop("__cap", "__w")


def mix(df: DataFrame, sources: DataFrame, key: str, size: str, id_col: str, seed: int = 0, also: tuple[str, ...] = ()) -> DataFrame:
    """Rows of df with their source's size and target, and ``taken`` = size times repetitions.

    Whole repetitions are floor(target / source size); one more goes to rows in the
    order of a seeded hash of the id as long as at least half of the row fits into
    the remaining fraction, so that each source ends within half a row of its
    target. A source with target equal to a whole multiple has no fraction. Null
    keys form a source of their own. Reruns and any partitioning agree, since the
    order depends on seed, id, size and the columns in ``also`` only. Rows of size 0 take 0.
    """
    order = [F.col(key).isNull(), F.col(key), F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce(F.col(id_col).cast("string"), F.lit("")))), F.col(id_col), F.col(size), *map(F.col, also)]
    laid = running_totals(df, order, {"__before": size}, rank="__rank")
    src = sources.withColumnRenamed("size", "source_size").withColumnRenamed(key, "__key").withColumn("__start", F.col("start"))
    out = laid.join(F.broadcast(src), laid[key].eqNullSafe(F.col("__key"))) if _small(src) else laid.join(src, laid[key].eqNullSafe(F.col("__key")))
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    whole = F.floor(ratio + 1e-12)
    room = (ratio - whole) * F.col("source_size")
    extra = (F.col("__before") - F.col("__start") + F.col(size) / 2 <= room) & (room > 1e-9)
    return out.withColumn("taken", (F.col(size) * (whole + extra.cast("int"))).cast("long")).drop("__before", "__rank", "__key", "__start", "start")


#: Sources up to which their table is broadcast; beyond it the join is by key.
BROADCAST_SOURCES = 100_000


def _small(src: DataFrame) -> bool:
    return src.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES


def source_table(sized: DataFrame, key: str, weights: tuple[int, ...]) -> DataFrame:
    """One row per source in code-point order, null last: size, weight, and the total of sizes before it."""
    per = cut(sized.groupBy(key).agg(F.sum("size").alias("size")))
    ranked = running_totals(per, [F.col(key).isNull(), F.col(key)], {"start": "size"}, rank="nth")
    cycle = F.array(*[F.lit(w) for w in weights])
    return ranked.withColumn("weight", F.element_at(cycle, (F.col("nth") % len(weights) + 1).cast("int"))).drop("nth")


def mix_sources(df: DataFrame, share: float = 1.5, max_epochs: float = 2.0, weights: tuple[int, ...] = WEIGHTS, seed: int = 0, also: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, source, size, source_size, target, taken and the columns in ``also`` (which order rows of one id) for every row of a table of documents."""
    sized = cut(df.select("doc_id", "source", word_count(F.col("text")).alias("size"), *also))
    src = water_fill(source_table(sized, "source", weights), F.sum("size") * F.lit(share), max_epochs)
    return mix(sized, cut(src), "source", "size", "doc_id", seed, also)


def repeat_rows(df: DataFrame, share: float = 1.5, max_epochs: float = 2.0, weights: tuple[int, ...] = WEIGHTS, seed: int = 0) -> DataFrame:
    """Rows of a table of documents, with all columns, as often as the mix of its sources takes them.

    A row goes by its id and a hash of all its columns, so rows that share an id, or
    have none, are taken each as planned for it; rows that agree in every column are
    written as often as all of them together are taken. Rows without words are not taken.
    """
    keyed = df.withColumn("__row", row_hash(df))
    plan = mix_sources(keyed, share, max_epochs, weights, seed, ("__row",)).where("size > 0")
    times = plan.groupBy(F.col("__row").alias("__plan"), F.col("doc_id").alias("__id")).agg(F.sum(F.expr("taken div size")).cast("int").alias("__times"), F.count("*").alias("__rows"))
    times = cut(times.where("__times > 0"))
    same = (keyed["__row"] == times["__plan"]) & keyed["doc_id"].eqNullSafe(times["__id"])
    out = keyed.join(times.where("__rows = 1"), same)
    alike = times.where("__rows > 1")
    if not alike.isEmpty():
        out = out.unionByName(keyed.join(alike, same).dropDuplicates(["__plan", "__id"]))
    return out.withColumn("__nth", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*[F.col(f"`{c}`") for c in df.columns])


def op9_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words taken of every document: 150 % of all words, sources weighing 3, 1, 2 in turn, at most twice each; empty and null texts 0."""
    out = mix_sources(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", F.col("source_size").cast("long"), F.round("target", 6).alias("target"), "taken", "source")


SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, CAST(len(list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')) AS BIGINT) AS size
  FROM documents
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS nth FROM d GROUP BY source
), w AS (
  SELECT source, source_size, CASE WHEN source_size = 0 THEN 0.0 WHEN nth % 3 = 0 THEN 3.0 WHEN nth % 3 = 1 THEN 1.0 ELSE 2.0 END AS weight FROM s
), total AS (SELECT 1.5 * sum(source_size) AS budget FROM w
), fill AS (
  SELECT 0 AS k, CAST((SELECT budget FROM total) / (SELECT sum(weight) FROM w) AS DOUBLE) AS level
  UNION ALL
  SELECT f.k + 1, CAST((SELECT budget - (SELECT coalesce(sum(2.0 * source_size), 0) FROM w WHERE weight * f.level >= 2.0 * source_size) FROM total)
                / (SELECT sum(weight) FROM w WHERE weight * f.level < 2.0 * source_size) AS DOUBLE)
  FROM fill f WHERE f.k < 40 AND EXISTS (SELECT 1 FROM w WHERE weight * f.level < 2.0 * source_size)
), lvl AS (SELECT max(level) AS level FROM fill
), t AS (
  SELECT w.source, source_size, least(2.0 * source_size, weight * level) AS target FROM w, lvl
), o AS (
  SELECT d.*, t.source_size, t.target,
         coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY md5('0|' || CAST(doc_id AS VARCHAR)), doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
         CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0 END AS ratio
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), r AS (SELECT *, floor(ratio + 1e-12) AS whole, (ratio - floor(ratio + 1e-12)) * source_size AS room FROM o)
SELECT doc_id, size, source_size, round(target, 6) AS target,
       CAST(size * (whole + CASE WHEN before + size / 2 <= room AND room > 1e-9 THEN 1 ELSE 0 END) AS BIGINT) AS taken, source
FROM r
"""
