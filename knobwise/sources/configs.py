"""Configuration files: units, published settings of four methods, comparison, readers and writers."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..fixtures import TRIALS, table, trials

#: Published settings per method for the second transaction system (14, 10, 8 and 7 knobs) and what is legible for the first; knobs under descriptive names.
SETTINGS = {
    ("OLTP-B", "tuner"): [("buffer_size", "4 G"), ("log_files_between_checkpoints", "540"), ("planner_memory_hint", "18 G"), ("background_writer_pages", "1000"), ("background_writer_delay", "213 ms"), ("checkpoint_share", "0.8"), ("deadlock_wait", "6s"), ("statistics_target", "78"), ("io_concurrency", "3"), ("checkpoint_interval", "1h")],
    ("OLTP-B", "expert"): [("background_writer_pages", "1000"), ("background_writer_multiplier", "4"), ("checkpoint_share", "0.9"), ("log_files_between_checkpoints", "32"), ("checkpoint_interval", "60 min"), ("row_cpu_cost", "0.03"), ("planner_memory_hint", "10 G"), ("subquery_flattening", "20"), ("join_flattening", "20"), ("maintenance_memory", "1 G"), ("random_read_cost", "1"), ("buffer_size", "2 G"), ("log_buffer", "32 M"), ("sort_memory", "150 M")],
    ("OLTP-B", "script"): [("checkpoint_share", "0.9"), ("log_files_between_checkpoints", "64"), ("statistics_target", "100"), ("planner_memory_hint", "23.3 G"), ("maintenance_memory", "1.9 G"), ("buffer_size", "7.8 G"), ("log_buffer", "16 M"), ("sort_memory", "40 M")],
    ("OLTP-B", "preset"): [("checkpoint_share", "0.9"), ("log_files_between_checkpoints", "16"), ("planner_memory_hint", "7.2 G"), ("maintenance_memory", "243 M"), ("stack_depth", "6 M"), ("buffer_size", "3.6 G"), ("log_buffer", "16 M")],
    ("OLTP-A", "tuner"): [("buffer_pool", "8.8 G"), ("log_file", "1.3 G"), ("flush_method", "O_DIRECT"), ("buffer_pools", "8"), ("thread_cache", "9")],
    ("OLTP-A", "expert"): [("buffer_pool", "12 G"), ("log_file", "1 G"), ("flush_method", "O_DIRECT"), ("double_write", "0")],
    ("OLTP-A", "script"): [("buffer_pool", "4 G"), ("buffer_pools", "4"), ("query_cache", "2 G"), ("query_cache_limit", "2 G"), ("query_cache_type", "1")],
    ("OLTP-A", "preset"): [("buffer_pool", "10.9 G"), ("log_file", "128 M"), ("flush_method", "O_DIRECT"), ("key_buffer", "16 M"), ("read_buffer", "256 k"), ("thread_cache", "20")],
}
#: Multiples of the units, to bytes and milliseconds.
UNITS = {"k": 1024.0, "M": 1048576.0, "G": 1073741824.0, "ms": 1.0, "s": 1000.0, "min": 60000.0, "h": 3600000.0, "": 1.0}
ROWS = [(dbms, method, knob, raw, i) for (dbms, method), pairs in SETTINGS.items() for i, (knob, raw) in enumerate(pairs)]
_ROWS = "c(dbms, method, knob, raw, position) AS (VALUES " + ", ".join(map(str, ROWS)) + ")"
_NUM, _UNIT = r"^([0-9.]+) *([A-Za-z]*)$", r"^[0-9.]+ *(k|M|G|ms|s|min|h)?$"


def published(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(ROWS, "dbms string, method string, knob string, raw string, position int")


def parse_units(df: DataFrame, raw: str = "raw") -> DataFrame:
    """value and unit of a setting: bytes for sizes, milliseconds for times; text without a number has a null value."""
    ok = F.col(raw).rlike(_UNIT)
    number, unit = F.regexp_extract(raw, _NUM, 1), F.when(ok, F.regexp_extract(raw, _NUM, 2)).otherwise("")
    factor = F.create_map(*[F.lit(x) for kv in UNITS.items() for x in kv])
    return df.withColumns({"unit": unit, "value": F.when(ok, number.try_cast("double") * factor[unit])})


#: SQL after a table c of settings.
_UNITS = f"p AS (SELECT *, CASE WHEN regexp_matches(raw, '{_UNIT}') THEN regexp_extract(raw, '{_NUM}', 2) ELSE '' END AS unit FROM c), v AS (SELECT *, CASE WHEN regexp_matches(raw, '{_UNIT}') THEN regexp_extract(raw, '{_NUM}', 1)::DOUBLE * CASE unit " + " ".join(f"WHEN '{u}' THEN {f}" for u, f in UNITS.items()) + " END END AS value FROM p)"
_PARSED = f"WITH {_ROWS}, {_UNITS}"

#: Methods whose settings the trials hold: the line number of a method's trials, and the text of each knob's setting in its configuration file (null: left alone).
METHODS = {"tuner": 1, "expert": 2, "script": 3, "preset": 4}
_FILE = [
    ("buffer_size", "concat(mem_l, ' G')"), ("log_file", "concat(256 * log_l, ' M')"), ("background_writer_delay", "CASE WHEN disc_l > 0 THEN concat(100 * disc_l, ' ms') END"),
    ("checkpoint_interval", "CASE WHEN tax_l > 0 THEN concat(10 * tax_l, ' min') END"), ("flush_method", "concat('method ', flush)"), ("durable", "CASE WHEN durable <> 'P' THEN durable END"),
]
_CHOSEN = ["mem_l", "log_l", "disc_l", "tax_l", "flush", "durable"]


def recorded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(dbms, method, knob, raw): for every workload of every system, the settings of each method's best trial."""
    t = trials(spark, sf_dir).where(F.col("line").isin(*METHODS.values()))
    best = t.groupBy("dbms", "workload", "line").agg(F.min(F.struct(F.round("latency", 9).alias("latency"), "trial_key", *_CHOSEN)).alias("b"))
    method = F.create_map(*[F.lit(x) for name, line in METHODS.items() for x in (line, name)])[F.col("line")]
    files = best.select(F.concat_ws("/", "dbms", "workload").alias("dbms"), method.alias("method"), "b.*").selectExpr("dbms", "method", *[f"{text} AS {knob}" for knob, text in _FILE])
    return files.unpivot(["dbms", "method"], [k for k, _ in _FILE], "knob", "raw").where("raw IS NOT NULL")


_RECORDED = f"""WITH {TRIALS}, b AS (SELECT dbms, workload, line, {", ".join(_CHOSEN)} FROM trials WHERE line <= 4 QUALIFY row_number() OVER (PARTITION BY dbms, workload, line ORDER BY round(latency, 9), trial_key, {", ".join(_CHOSEN)}) = 1),
a AS (SELECT concat_ws('/', dbms, workload) AS dbms, CASE line {" ".join(f"WHEN {line} THEN '{name}'" for name, line in METHODS.items())} END AS method, unnest([{", ".join(f"'{k}'" for k, _ in _FILE)}]) AS knob, unnest([{", ".join(text for _, text in _FILE)}]) AS raw FROM b),
c AS (SELECT * FROM a WHERE raw IS NOT NULL), {_UNITS}"""


def _compared_sql(a: str, b: str) -> str:
    return f"{_RECORDED}, x AS (SELECT dbms, knob, raw AS raw_a, value AS a FROM v WHERE method = '{a}'), y AS (SELECT dbms, knob, raw AS raw_b, value AS b FROM v WHERE method = '{b}') SELECT *, round(a / nullif(b, 0), 6) AS ratio FROM x FULL JOIN y USING (dbms, knob)"


def compare(df: DataFrame, a: str, b: str) -> DataFrame:
    """Knobs of two methods side by side: who sets what, and the ratio of the settings."""
    x = df.where(F.col("method") == a).select("dbms", "knob", F.col("raw").alias("raw_a"), F.col("value").alias("a"))
    y = df.where(F.col("method") == b).select("dbms", "knob", F.col("raw").alias("raw_b"), F.col("value").alias("b"))
    return x.join(y, ["dbms", "knob"], "full").withColumn("ratio", F.round(F.try_divide("a", "b"), 6))


def knob_overlap(df: DataFrame) -> DataFrame:
    """For every two methods of a system: how many knobs both set, and how many to the same value."""
    a, b = df.alias("a"), df.alias("b")
    same = (F.col("a.dbms") == F.col("b.dbms")) & (F.col("a.knob") == F.col("b.knob")) & (F.col("a.method") < F.col("b.method"))
    return a.join(b, same).groupBy(F.col("a.dbms").alias("dbms"), F.col("a.method").alias("m1"), F.col("b.method").alias("m2")).agg(F.count("*").alias("both_set"), F.sum((F.col("a.raw") == F.col("b.raw")).cast("long")).alias("equal"))


def scratch(spark: SparkSession) -> str:
    """A folder that all executors share; a temporary one where none is set and all run on this machine."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    return named or tempfile.mkdtemp(prefix="knobwise-")


def staged(df: DataFrame) -> DataFrame:
    """The same rows, written once to the shared folder, for what reads them several times."""
    path = f"{scratch(df.sparkSession)}/staged-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Write and read back with the schema given, malformed records to null."""
    path = f"{scratch(df.sparkSession)}/rt-{uuid.uuid4().hex}"
    df.write.format(kind).options(header="true").save(path)
    reader = df.sparkSession.read.schema(df.schema)
    return (reader.options(header="true", mode="PERMISSIVE") if kind == "csv" else reader).format(kind).load(path)


def read_jdbc(spark: SparkSession, url: str, query: str, column: str, low: int, high: int, parts: int) -> DataFrame:
    """Metrics or settings from a database, in parallel by ranges of a numeric column (needs a driver on the class path)."""
    return spark.read.format("jdbc").options(url=url, query=query, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts).load()


def q_sinks(spark, d):
    """A partitioned table round-tripped: the same sums per partition."""
    out = table(spark, d, "orders").withColumn("year", F.year("o_orderdate"))
    path = f"{scratch(spark)}/sink-{uuid.uuid4().hex}"
    out.repartition("year").write.partitionBy("year").parquet(path)
    return spark.read.parquet(path).groupBy("year").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


QUERIES = {
    "parse_units": (lambda s, d: parse_units(published(s)).select("dbms", "method", "knob", "raw", "value", "unit"), f"{_PARSED} SELECT dbms, method, knob, raw, value, unit FROM v"),
    "config_compare": (
        lambda s, d: compare(parse_units(recorded(s, d)).select("dbms", "method", "knob", "raw", "value"), "tuner", "expert"),
        _compared_sql("tuner", "expert"),
    ),
    "config_compare_preset": (
        lambda s, d: compare(parse_units(recorded(s, d)).select("dbms", "method", "knob", "raw", "value"), "script", "preset"),
        _compared_sql("script", "preset"),
    ),
    "knob_overlap": (lambda s, d: knob_overlap(published(s)), f"WITH {_ROWS} SELECT a.dbms, a.method AS m1, b.method AS m2, count(*) AS both_set, CAST(sum((a.raw = b.raw)::INT) AS BIGINT) AS equal FROM c a JOIN c b ON a.dbms = b.dbms AND a.knob = b.knob AND a.method < b.method GROUP BY 1, 2, 3"),
    "knobs_modified": (lambda s, d: published(s).groupBy("dbms", "method").agg(F.count("*").alias("n")), f"WITH {_ROWS} SELECT dbms, method, count(*) AS n FROM c GROUP BY 1, 2"),
    "scan_json": (lambda s, d: round_trip(published(s), "json"), f"WITH {_ROWS} SELECT dbms, method, knob, raw, CAST(position AS INT) AS position FROM c"),
    "scan_csv": (lambda s, d: round_trip(published(s), "csv"), f"WITH {_ROWS} SELECT dbms, method, knob, raw, CAST(position AS INT) AS position FROM c"),
    "sink_roundtrip": (q_sinks, "SELECT CAST(year(o_orderdate) AS INT) AS year, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY 1"),
}
