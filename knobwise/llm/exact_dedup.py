"""Exact dedup by progressive refinement (DataFrame functions only).

Rows are grouped by the length of the normalised text, then by a hash of its
prefix, then by a hash of the whole. Only rows whose (length, prefix hash) occurs
more than once go on to the third step: their group keys are folded to a fixed
number of slots, so the table that prunes the second read has a proven size bound
and is broadcast, and no text is ever shuffled. With very many groups all slots
fill up and the prune lets all rows pass; the result stays the same.

Normalised: the text without space and U+0009 to U+000D. Null counts as empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACES, cut, table

#: Slots of the table that prunes the second read; bounds what is broadcast.
SLOTS = 1 << 20
PREFIX = 128


def normalised(col: Column) -> Column:
    return F.translate(F.coalesce(col, F.lit("")), SPACES, "")


def _signed(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return df.select(F.col(id_col).alias("id"), F.char_length(text).alias("points"), normalised(F.col(text_col)).alias("norm")).withColumns(
        {"len": F.octet_length("norm"), "head": F.xxhash64(F.substring("norm", 1, PREFIX))}
    )


def exact_dedup(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest_all: bool = False) -> DataFrame:
    """One row per input row: id_col, keep_id, group_size, kept (and text_sha256 with digest_all).

    Of equal texts the row with the most code points in the original text stays,
    then the one with the smallest id; a null id counts as greater than any other.
    Of repeated rows that agree in id and text, one is kept. Rows that share no
    text with another have keep_id equal to their own id. Only id_col and text_col
    of df are read, so other columns may have any name. Empty in, empty out.
    """
    signed = _signed(df, id_col, text_col)
    slot = F.pmod(F.xxhash64("len", "head"), F.lit(SLOTS)).cast("int")
    groups = signed.groupBy("len", "head").agg(F.count("*").alias("n")).where("n > 1")
    slots = groups.select(slot.alias("slot")).distinct().withColumn("open", F.lit(True))
    full = F.sha2(F.col("norm").cast("binary"), 256)
    rows = signed.withColumn("slot", slot).join(F.broadcast(slots), "slot", "left")
    rows = rows.select("id", "points", "len", "head", F.coalesce("open", F.lit(False)).alias("open"), (full if digest_all else F.when(F.col("open"), full)).alias("sha"))
    # rows that agree in id and text are counted now, so that the join below is the only use of its key
    rows = cut(rows.groupBy(*rows.columns).agg(F.count("*").cast("int").alias("times")))
    best = F.struct(F.col("points"), F.col("id").isNotNull().alias("has"), (-F.col("id")).alias("neg"))
    found = rows.where("open").groupBy("len", "head", "sha").agg(F.max(best).alias("best"), F.sum("times").alias("size")).where("size > 1")
    found = cut(found.select(F.concat_ws(":", "len", "head", "sha").alias("key"), (-F.col("best.neg")).alias("keep"), "size"))
    rows = rows.withColumn("key", F.when(F.col("open"), F.concat_ws(":", "len", "head", "sha")).otherwise(F.concat_ws(":", F.lit("own"), "len", "head")))
    out = rows.join(found, "key", "left").withColumn("nth", F.explode(F.sequence(F.lit(1), F.col("times"))))
    return out.select(
        F.col("id").alias(id_col),
        F.when(F.col("size").isNull(), F.col("id")).otherwise(F.col("keep")).alias("keep_id"),
        F.coalesce("size", F.lit(1)).cast("long").alias("group_size"),
        (F.when(F.col("size").isNull(), F.lit(True)).otherwise(F.col("id").eqNullSafe(F.col("keep"))) & (F.col("nth") == 1)).alias("kept"),
        *([F.col("sha").alias("text_sha256")] if digest_all else []),
    )


#: Rows up to which the table of dropped rows is broadcast (two longs each); beyond that it is joined by key.
BROADCAST_DROPPED = 500_000


def keep_first(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of df that exact_dedup keeps, with all their columns; of rows that agree in id and text, any one."""
    row_hash = F.xxhash64(id_col, F.sha2(normalised(F.col(text_col)).cast("binary"), 256))
    decided = exact_dedup(df, id_col, text_col, digest_all=True).groupBy(F.xxhash64(id_col, "text_sha256").alias("__row"), F.col(id_col).alias("__id"))
    odd = cut(decided.agg(F.max("kept").alias("__kept"), F.count("*").alias("__times")).where("not __kept or __times > 1"))
    few = odd.limit(BROADCAST_DROPPED + 1).count() <= BROADCAST_DROPPED
    keyed = df.withColumn("__row", row_hash)
    same = (keyed["__row"] == odd["__row"]) & keyed[id_col].eqNullSafe(odd["__id"])
    rest = keyed.join(F.broadcast(odd) if few else odd, same, "left_anti")
    again = odd.where("__kept")
    if not again.isEmpty():
        rest = rest.unionByName(keyed.join(again, same, "left_semi").dropDuplicates([id_col, "__row"]))
    return rest.select(*[F.col(f"`{c}`") for c in df.columns])


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents with the document that stays for theirs, the size of their group and a digest; null counts as the empty text."""
    return exact_dedup(table(spark, sf_dir, "documents"), digest_all=True).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


SQL = r"""
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS points,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm
  FROM documents
), g AS (
  SELECT *, count(*) OVER (PARTITION BY norm) AS group_size,
         first_value(doc_id) OVER (PARTITION BY norm ORDER BY points DESC, doc_id) AS keep_id
  FROM t
)
SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256
FROM g
"""
