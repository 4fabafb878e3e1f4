"""Helpers that the training-data operators share.

Staged tables and checkpoints go to the folder that ``spark.checkpoint.dir``
names, which every executor of a cluster reads; only where that setting is
missing and Spark runs on one machine (tests) a temporary folder is made.
"""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: The white space that separates words in every contract: space and U+0009 to U+000D.
SPACES = " \t\n\x0b\f\r"


def shared_dir(spark: SparkSession) -> str:
    """The folder for staged tables, readable by all executors."""
    sc = spark.sparkContext
    held = sc._jsc.sc().getCheckpointDir()
    if held.isDefined():
        return held.get()
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not sc.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="knobwise-"))
    return sc._jsc.sc().getCheckpointDir().get()


def stage(df: DataFrame, name: str = "stage") -> DataFrame:
    """Write df as Parquet into the shared folder and read it back.

    The written table cuts the lineage, survives lost executors and carries no
    claim on its partitioning, so that later joins are free to split hot keys.
    """
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_path = path
    return out


def unstage(df: DataFrame) -> None:
    """Delete what stage() wrote for this very DataFrame, once nothing reads it any more."""
    spark = df.sparkSession
    path = spark._jvm.org.apache.hadoop.fs.Path(df.staged_path)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more, instead of whenever the driver happens to collect its garbage."""
    gc.collect()
    spark._jvm.System.gc()


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the shared folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def row_hash(df: DataFrame) -> Column:
    """A hash of all columns of a row; rows that agree in it and in their id are one and the same."""
    return F.xxhash64(*[F.col(f"`{f.name}`") for f in df.schema.fields if "map<" not in f.dataType.simpleString()])


#: Rows up to which a table of decisions is broadcast (three longs each); beyond that it is joined by key.
BROADCAST_DECIDED = 500_000


#: What operators hold in this worker from one task to the next.
_HELD: dict[str, dict] = {}


def held_in_worker(owner: str) -> dict:
    """A dict that an operator keeps in a worker over its tasks; it is emptied when a lean() task of another owner begins there."""
    return _HELD.setdefault(owner, {})


def trim() -> None:
    """Give free memory back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    give = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of the GNU library only
    if give is not None:
        give(0)


def drop_others(owner: str) -> None:
    """Empty what operators other than owner hold in this worker."""
    others = [held for name, held in _HELD.items() if name != owner and held]
    for held in others:
        held.clear()
    if others:
        trim()


def lean(work: Callable, owner: str = "") -> Callable:
    """A function for mapInArrow that first drops what others than owner hold in the worker and gives its free memory back to the system when a task ends, since Spark keeps the worker for later stages."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_others(owner)
        yield from work(batches)
        trim()

    return run


def slices(batch: pa.RecordBatch, column: str, most: int) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with about ``most`` bytes in a string column each; a longer value is alone."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    begin, total = 0, 0
    for i, s in enumerate(sizes.tolist()):
        if total and total + s > most:
            yield batch.slice(begin, i - begin)
            begin, total = i, 0
        total += s
    if batch.num_rows > begin:
        yield batch.slice(begin)


def crc_of_id(col: str = "doc_id") -> Column:
    """crc32 of the decimal text of an id, the source of train and hold-out folds; 0 for null."""
    return F.coalesce(F.crc32(F.col(col).cast("string").cast("binary")), F.lit(0))


def running_totals(df: DataFrame, order: list[Column], sums: dict[str, str], rank: str = "rank") -> DataFrame:
    """Rows of df with their global 0-based rank in ``order`` and totals over the rows before.

    ``sums`` maps a new column to the column that it adds up. One range exchange
    deals the rows out, the number of each range is stored with its rows, and only
    one row per range is summed in one task; there is no window over all rows.
    ``order`` should end in a column that tells rows apart: then a hot key is cut
    like any other. Equal rows get consecutive ranks in any order. Empty in, empty out.
    """
    spark = df.sparkSession
    parts = max(2, int(spark.conf.get("spark.sql.shuffle.partitions")))
    names = [f"__o{i}" for i in range(len(order))]
    keyed = df.select("*", *[c.alias(n) for c, n in zip(order, names, strict=True)])
    dealt = stage(keyed.repartitionByRange(parts, *names).withColumn("__range", F.spark_partition_id()), "ranges")
    before = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    totals = dealt.groupBy("__range").agg(F.count("*").alias("__n"), *[F.sum(c).alias(f"__s_{n}") for n, c in sums.items()])
    offsets = totals.select(
        "__range",
        F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__n0"),
        *[F.coalesce(F.sum(f"__s_{n}").over(before), F.lit(0)).alias(f"__b_{n}") for n in sums],
    )
    inner = Window.partitionBy("__range").orderBy(*names)
    prior = inner.rowsBetween(Window.unboundedPreceding, -1)
    out = dealt.join(F.broadcast(offsets), "__range")  # at most one row per range
    return out.select(
        *[F.col(f"`{c}`") for c in df.columns],
        (F.row_number().over(inner) - 1 + F.col("__n0")).cast("long").alias(rank),
        *[(F.coalesce(F.sum(c).over(prior), F.lit(0)) + F.col(f"__b_{n}")).alias(n) for n, c in sums.items()],
    )
