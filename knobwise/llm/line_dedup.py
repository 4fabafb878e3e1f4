"""Line dedup by winnowing over line hashes.

Lines are hashed; a gram is a run of consecutive lines with at least half of
``min_words`` words, a window the shortest run from a line on with at least
``min_words``. Of the grams inside a window the least hash is selected, the last of
equals: a choice that depends on nothing outside the window, so two copies of a run
with min_words words always select the same place. Each selected place is joined,
by the hash of its window, to the first document and place that has this window;
from there matches are extended line by line in both directions, and the later run
is deleted. The first copy of every line stays.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, slices, stage, table

MIN_WORDS = 50


def line_hashes(text: str | None) -> tuple[list[int], np.ndarray, np.ndarray]:
    """Numbers, hashes and word counts of the lines of a text that aren't blank; white space at the ends doesn't count."""
    numbers, hashes, words = [], [], []
    for k, line in enumerate((text or "").split("\n")):
        line = line.strip()
        if line:
            numbers.append(k)
            hashes.append(xxhash.xxh3_64_intdigest(line))
            words.append(len(line.split()))
    return numbers, np.array(hashes, np.uint64), np.array(words, np.int64)


def run_hash(hashes: np.ndarray, begin: int, end: int) -> int:
    """Hash of the lines begin..end (without end) as a run."""
    return xxhash.xxh3_64_intdigest(hashes[begin:end].tobytes(), seed=end - begin) >> 1


def winnow(hashes: np.ndarray, words: np.ndarray, min_words: int = MIN_WORDS) -> list[tuple[int, int]]:
    """(hash of the window, selected line) of every window."""
    n = len(hashes)
    if not n or words.sum() < min_words:
        return []
    before = np.concatenate([[0], np.cumsum(words)])
    gram_end = np.searchsorted(before, before[:-1] + (min_words + 1) // 2)  # of the gram from each line on; n + 1: none
    window_end = np.searchsorted(before, before[:-1] + min_words)
    grams = [run_hash(hashes, i, e) if e <= n else None for i, e in enumerate(gram_end.tolist())]
    out = []
    for s, e in enumerate(window_end.tolist()):
        if e > n:
            break
        best = None
        for i in range(s, e):
            if gram_end[i] > e:
                break
            if best is None or grams[i] <= grams[best]:
                best = i
        out.append((run_hash(hashes, s, e), best))
    return out


def extend(a: list[int], i: int, b: list[int], j: int) -> tuple[int, int]:
    """The run of b around line j that equals that of a around i, as (begin, end) in b."""
    back = 0
    while back < i and back < j and a[i - back - 1] == b[j - back - 1]:
        back += 1
    ahead, most = 0, min(len(a) - i, len(b) - j)
    while ahead < most and a[i + ahead] == b[j + ahead]:
        ahead += 1
    return j - back, j + ahead


def merged(runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for b, e in sorted(runs):
        if out and b <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], e))
        else:
            out.append((b, e))
    return out


def repeated_lines(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_words: int = MIN_WORDS) -> DataFrame:
    """id_col, n_lines, n_removed and removed array<int> (numbers of the lines to delete, from 0) for every document.

    Documents come in the order of their ids, null last, and of equal ids by their
    text's hash; rows that agree in both are one document, and each gets its result. A run is
    deleted if it holds at least min_words words and the same lines stand earlier,
    in this or another document. Null, empty and blank texts have no lines to
    delete. Blank lines neither match nor part a run.
    """

    def lines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["id", "crc", "n_lines", "numbers", "h", "keys", "anchors"]
        for whole in batches:
            for batch in slices(whole, "text", 4 << 20):
                cols: list = [[] for _ in names[1:]]
                for t in batch.column("text").to_pylist():
                    numbers, h, words = line_hashes(t)
                    fp = winnow(h, words, min_words)
                    row = (xxhash.xxh3_64_intdigest(t or "") >> 1, (t or "").count("\n") + 1 if t else 0, numbers, h.view(np.int64), [k for k, _ in fp], [i for _, i in fp])
                    for c, v in zip(cols, row, strict=True):
                        c.append(v)
                kinds = (pa.int64(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([batch.column("id"), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)]], names)

    kind = df.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, crc long, n_lines int, numbers array<int>, h array<long>, keys array<long>, anchors array<int>"
    docs = df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(lines, schema)
    docs = stage(docs.withColumn("doc", F.struct(F.col("id").isNull().alias("none"), F.col("id"), F.col("crc"))), "lines")
    occ = docs.select("doc", F.explode(F.arrays_zip("keys", "anchors")).alias("f")).select("doc", F.col("f.keys").alias("key"), F.col("f.anchors").alias("at"))
    place = F.struct("doc", "at")
    first = cut(occ.groupBy("key").agg(F.min(place).alias("first"), F.count("*").alias("n")).where("n > 1").select("key", "first"))
    found = occ.join(first, "key").where(place > F.col("first"))
    pairs = cut(found.groupBy("doc", F.col("first.doc").alias("other")).agg(F.collect_set(F.struct(F.col("at").alias("j"), F.col("first.at").alias("i"))).alias("at")))
    needed = cut(pairs.select(F.col("doc")).union(pairs.select("other")).distinct())
    h = cut(docs.select("doc", "h").join(needed, "doc", "left_semi").groupBy("doc").agg(F.first("h").alias("h")))
    both = pairs.join(h, "doc").join(h.select(F.col("doc").alias("other"), F.col("h").alias("g")), "other")

    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            begins, ends = [], []
            for at, b, a in zip(batch.column("at").to_pylist(), batch.column("h").to_pylist(), batch.column("g").to_pylist(), strict=True):
                got = set()
                for p in sorted(at, key=lambda p: (p["j"] - p["i"], p["j"])):
                    got.add(extend(a, p["i"], b, p["j"]))
                m = merged(list(got))
                begins.append([x for x, _ in m])
                ends.append([y for _, y in m])
            yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array(begins, pa.list_(pa.int32())), pa.array(ends, pa.list_(pa.int32()))], ["doc", "begins", "ends"])

    doc_kind = both.schema["doc"].dataType.simpleString()
    got = both.select("doc", "at", "h", "g").mapInArrow(runs, f"doc {doc_kind}, begins array<int>, ends array<int>")
    gone = got.select("doc", F.explode(F.arrays_zip("begins", "ends")).alias("r")).select("doc", F.explode(F.sequence(F.col("r.begins"), F.col("r.ends") - 1)).alias("k"))
    gone = cut(gone.distinct().groupBy("doc").agg(F.array_sort(F.collect_list("k")).alias("gone")))
    one = docs.groupBy("doc").agg(F.first("n_lines").alias("n_lines"), F.first("numbers").alias("numbers"), F.count("*").cast("int").alias("rows"))
    out = one.join(gone, "doc", "left").withColumn("removed", F.coalesce(F.transform("gone", lambda k: F.element_at("numbers", k + 1)), F.array().cast("array<int>")))
    out = out.withColumn("nth", F.explode(F.sequence(F.lit(1), F.col("rows"))))
    return out.select(F.col("doc.id").alias(id_col), F.col("doc.crc").alias("text_hash"), F.col("n_lines").cast("int"), F.size("removed").alias("n_removed"), "removed")


def without_lines(df: DataFrame, removed: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of df with the lines that repeated_lines() names taken out of their texts; for ids that are unique. Null texts stay null."""
    some = removed.where("n_removed > 0").select(F.col(id_col).alias("__id"), "removed")
    lines = F.split(F.col(text_col), "\n", -1)
    left = F.array_join(F.transform(F.filter(F.transform(lines, lambda x, i: F.struct(x.alias("x"), i.alias("i"))), lambda s: ~F.array_contains("removed", s["i"])), lambda s: s["x"]), "\n")
    out = df.join(some, df[id_col].eqNullSafe(F.col("__id")), "left")
    return out.withColumn(text_col, F.when(F.col("removed").isNull(), F.col(text_col)).otherwise(left)).drop("__id", "removed")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The numbers of the lines to delete from each of the documents, one row per row: runs of at least MIN_WORDS words that stand earlier."""
    return repeated_lines(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", "removed")
