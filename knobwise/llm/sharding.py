"""Sharding along a Hilbert curve.

Several metadata dimensions are quantised to a few bits each, rows are ordered by
their index on the curve, and the order is cut into runs. Rows that are close in
all dimensions come to lie in the same or neighbouring shards, so that minimum and
maximum statistics of each dimension prune files.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import running_totals, table

BITS = 6


def hilbert_index(points: np.ndarray, bits: int) -> np.ndarray:
    """Index on the curve for rows of non-negative integers below 2**bits, one column per dimension.

    Works on all rows at once: undo the excess rotations from the highest bit down,
    Gray-encode, then interleave the bits of the dimensions.
    """
    x = points.astype(np.int64).copy()
    dims = x.shape[1]
    for level in range(bits - 1, 0, -1):
        q, low = 1 << level, (1 << level) - 1
        for d in range(dims):
            on = (x[:, d] & q) != 0
            swap = np.where(on, 0, (x[:, 0] ^ x[:, d]) & low)
            x[:, 0] ^= np.where(on, low, swap)
            x[:, d] ^= swap
    for d in range(1, dims):
        x[:, d] ^= x[:, d - 1]
    flip = np.zeros(len(x), np.int64)
    for level in range(bits - 1, 0, -1):
        flip ^= np.where((x[:, -1] & (1 << level)) != 0, (1 << level) - 1, 0)
    x ^= flip[:, None]
    index = np.zeros(len(x), np.int64)
    for level in range(bits - 1, -1, -1):
        for d in range(dims):
            index = (index << 1) | ((x[:, d] >> level) & 1)
    return index


def category_cell(col: Column, bits: int = BITS) -> Column:
    """A text dimension: hashed to a cell, null to cell 0. Equality filters prune on it."""
    return F.when(col.isNull(), F.lit(0)).otherwise(F.crc32(col.cast("string").cast("binary")) % F.lit((1 << bits) - 1) + 1).cast("int")


def size_cell(col: Column, bits: int = BITS) -> Column:
    """A count dimension on a logarithmic scale over 24 doublings; null and 0 to cell 0, larger counts to the last cell."""
    steps = F.floor(F.log2(F.greatest(F.coalesce(col, F.lit(0)), F.lit(0)).cast("double") + 1) * F.lit((1 << bits) / 24))
    return F.least(steps, F.lit((1 << bits) - 1)).cast("int")


def curve_udf(bits: int = BITS):
    """Arrow UDF from an array of cells to the index on the curve."""

    @F.pandas_udf("long")
    def curve(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for cells in batches:
            yield pd.Series(hilbert_index(np.stack(cells.to_numpy()), bits) if len(cells) else [], dtype="int64")

    return curve


def hilbert_shards(df: DataFrame, cells: list[Column], tie: list[Column], size: Column, shards: int, law: str = "rows", bits: int = BITS) -> DataFrame:
    """df with curve, shard and slot: runs of the curve order, cut by ``law``.

    ``rows``: shard r * shards // n, so counts differ by at most one. ``bytes``: the
    run that the middle of the row's bytes falls into, so sizes differ by less than
    the largest row. ``tie`` orders rows of one cell and makes reruns agree; a hot
    cell is cut by it like any other place. slot counts from 0 without gaps within
    a shard. An empty table gives no rows; with fewer rows than shards some shards
    stay empty. Only the columns of df are carried, so drop texts before.
    """
    if law not in ("rows", "bytes"):
        raise ValueError(law)
    keyed = df.withColumns({"curve": curve_udf(bits)(F.array(*cells)), "__size": size.cast("long")})
    ranked = running_totals(keyed, [F.col("curve"), *tie], {"__before": "__size"}, rank="__rank")
    total = keyed.agg(F.count("*").alias("n"), F.coalesce(F.sum("__size"), F.lit(0)).alias("bytes")).first()
    ranked = ranked.withColumns({"__n": F.lit(total["n"]).cast("long"), "__bytes": F.lit(total["bytes"]).cast("long")})
    if law == "rows":
        shard = F.expr(f"(__rank * {shards}) div __n")
        return ranked.withColumns({"shard": shard.cast("int"), "slot": F.expr(f"__rank - (({shard_first(shards)}))").cast("long")}).drop("__size", "__before", "__rank", "__n", "__bytes")
    middle = F.expr(f"least({shards - 1}, cast(((__before + __size / 2) * {shards}) / greatest(__bytes, 1) as int))")
    ranked = ranked.withColumn("shard", middle)
    first = ranked.groupBy("shard").agg(F.min("__rank").alias("__first"))  # one row per shard
    return ranked.join(F.broadcast(first), "shard").withColumn("slot", F.col("__rank") - F.col("__first")).select(*df.columns, "curve", "shard", "slot")


def shard_first(shards: int) -> str:
    """SQL for the rank at which the shard of ``__rank`` starts: the least r with r * shards div n equal to it."""
    return f"(((__rank * {shards}) div __n) * __n + {shards} - 1) div {shards}"


def op3_hilbert_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 16 shards of equal counts along a curve over lang, source and size."""
    docs = table(spark, sf_dir, "documents")
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    rows = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), "lang", "source")
    cells = [category_cell(F.col("lang")), category_cell(F.col("source")), size_cell(F.col("size"))]
    tie = [F.col("text_crc32"), F.col("doc_id")]
    out = hilbert_shards(rows, cells, tie, F.col("size"), 16, "rows")
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")
