"""The engine on the given tables: entry, planted truth, plans, streams."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from knobwise.fixtures import METRICS, trials
from knobwise.operators import encode, factor, lasso, mapping, relational
from knobwise.operators.linalg import moments
from knobwise.plans import rules
from knobwise.queries import registered
from knobwise.sources.repository import Repository
from knobwise.streaming import readings
from knobwise.streaming.refresh import Refresher

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def test_entry_has_rows(spark):
    assert entry.entry(spark).count() > 0


@pytest.mark.parametrize("name", ["metric_rollup", "counter_delta", "workload_map", "match_stability", "map_overlap", "gp_inputs", "start_points", "set_except", "vec_knn", "ols_fit", "lasso_fit", "knob_rank", "gp_two_point", "config_compare", "ycsb_scan", "tpcc_stock_level", "wiki_read_user", "tpch_q21", "join_asof", "stream_session"])
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    f, sql = registered()[name]
    df = f(spark, sf)
    cols = sorted(df.columns)
    want = con.execute(f'SELECT {", ".join(chr(34) + c + chr(34) for c in cols)} FROM ({sql})').fetchall()
    got = [tuple(r[c] for c in cols) for r in df.collect()]
    close = lambda a, b: a == b or (isinstance(a, float) and abs(a - b) <= 1e-4 * max(1, abs(a)))
    key = lambda r: tuple(f"{x:.3f}" if isinstance(x, float) else str(x) for x in r)
    assert len(got) == len(want)
    assert all(close(a, b) for x, y in zip(sorted(got, key=key), sorted(want, key=key), strict=True) for a, b in zip(x, y, strict=True))


def test_every_sql_has_its_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_knobs_rank_as_planted(spark, sf):
    path = lasso.rank_knobs_multi(trials(spark, sf), ["latency"])
    order = [r["knob"] for r in lasso.rank_knobs(path).orderBy("position").collect()]
    assert set(order[:2]) == {"mem", "log"} and set(order[:4]) == {"mem", "log", "disc", "flush"}
    assert {(r["a"], r["b"]) for r in lasso.knob_dependencies(path).orderBy("step").limit(1).collect()} == {("log", "mem")}


def test_metrics_prune_to_planted_groups(spark, sf):
    got = factor.prune_metrics(trials(spark, sf), METRICS, "pc").collect()
    by = {r["metric"]: r["cluster"] for r in got}
    assert "const_m" not in by
    for group in (("pages_read", "bytes_read", "read_wait"), ("log_flush", "log_wait", "log_bytes"), ("rows_sorted", "cpu_ms"), ("net_bytes", "net_pkts")):
        assert len({by[m] for m in group}) == 1
    assert len({by[g] for g in ("pages_read", "log_flush", "rows_sorted", "net_bytes")}) == 4
    assert sum(r["kept"] for r in got) == len(set(by.values()))


def test_holes_are_filled_by_regression(spark):
    cells = spark.createDataFrame([("m", "w", f"{i}-{j}", float(i + j), 1) for i in range(5) for j in range(5) if (i, j) != (2, 2)], "metric string, workload string, config string, med double, repeats long")
    grid = spark.createDataFrame([(f"{i}-{j}",) for i in range(5) for j in range(5)], "config string")
    got = {r["config"]: r["med"] for r in mapping.fill_by_regression(cells, grid).collect()}
    assert len(got) == 25 and abs(got["2-2"] - 4) < 0.5


def test_a_slice_reads_its_partitions_only(spark, sf, tmp_path):
    repo = Repository(spark, str(tmp_path / "repo"))
    repo.append(trials(spark, sf).select("dbms", "version", "hardware", "workload", "latency"))
    plan = repo.slice("N", "F", 2, "Brand#7").select("latency")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(dbms" in plan and "PushedFilters: [IsNotNull(workload), EqualTo(workload,Brand#7)]" in plan
    assert repo.without("Brand#7").where("workload = 'Brand#7'").count() == 0


def test_standardize_makes_constants_zero_and_survives_nulls(spark):
    df = spark.createDataFrame([(1.0, 5.0), (3.0, 5.0), (None, 5.0)], "a double, b double")
    rows = encode.standardize(df, ["a", "b"]).collect()
    assert [r["a"] for r in rows] == [-1.0, 1.0, None] and {r["b"] for r in rows} == {0.0}
    assert encode.standardize(df.where("false"), ["a", "b"]).count() == 0


def test_exact_quantiles_equal_numpy_with_ties_nulls_and_one_value(spark):
    rng = np.random.default_rng(4)
    x, y = rng.normal(size=30_000), np.round(rng.exponential(size=30_000) * 3)
    df = spark.createDataFrame([(float(a), float(b), 7.0, None) for a, b in zip(x, y, strict=True)] + [(None, 1e6, 7.0, None)], "a double, b double, c double, d double")
    at = [k / 10 for k in range(1, 10)]
    for accuracy in (10_000, 20):  # the second leaves wide brackets
        got = encode.exact_quantiles(df, list("abcd"), at, accuracy)
        assert np.allclose(got["a"], np.quantile(x, at), atol=1e-12) and np.allclose(got["b"], np.quantile(np.append(y, 1e6), at), atol=1e-12)
        assert got["c"] == [7.0] * 9 and got["d"] is None
    assert encode.exact_quantiles(df.where("false"), ["a"], at) == {"a": None}


def test_decile_scale_ranks_without_a_percentile_of_whole_columns(spark, sf):
    df = trials(spark, sf).select("latency", "price")
    got = encode.decile_scale(df, ["latency", "price"])
    assert "percentile(" not in got._jdf.queryExecution().analyzed().toString()
    n = [r["count"] for r in got.groupBy("latency").count().orderBy("latency").collect()]
    assert len(n) == 10 and max(n) - min(n) <= 2


def test_late_rows_are_left_out_and_restart_adds_nothing(spark, tmp_path):
    folder = tmp_path / "in"
    row = lambda i, ts: (i, ts, 1, "click", 1.0)
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    out = str(tmp_path / "out")

    def run():
        s = spark.readStream.schema(schema).parquet(str(folder)).withWatermark("ts", "10 minutes")
        q = readings.tumbling(s, "5 minutes", ["event_type"]).writeStream.format("parquet").option("path", out).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
        q.awaitTermination()
        return {r["start_ts"]: r["n"] for r in spark.read.parquet(out).collect()}

    part = lambda rows: spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.to_timestamp("ts")).write.mode("append").parquet(str(folder))
    part([row(1, "2024-01-01 00:01:00"), row(2, "2024-01-01 02:00:00")])
    first = run()
    part([row(3, "2024-01-01 00:02:00"), row(4, "2024-01-01 04:00:00")])
    second = run()
    assert first == {"2024-01-01 00:00:00": 1}
    assert second["2024-01-01 00:00:00"] == 1 and second["2024-01-01 02:00:00"] == 1
    assert run() == second


@pytest.mark.parametrize("name", ["stream_dedup", "stream_session", "stream_static_join"])
def test_stream_results_stay_off_the_driver(spark, sf, name):
    df = registered()[name][0](spark, sf)
    plan = df._jdf.queryExecution().analyzed().toString()
    assert "MemoryPlan" not in plan and df.inputFiles() and df.count() > 0


def test_a_stream_without_rows_gives_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], "event_id long, value double").write.parquet(str(tmp_path / "in"))
    got = readings.collected(spark.readStream.schema("event_id long, value double").parquet(str(tmp_path / "in")))
    assert got.columns == ["event_id", "value"] and got.count() == 0


def test_refresh_by_batches_equals_one_pass(spark, sf, tmp_path):
    cols = ["mem", "log", "disc", "latency"]
    trials(spark, sf).select(*cols, "line").repartition(4).write.parquet(str(tmp_path / "in"))
    schema = spark.read.parquet(str(tmp_path / "in")).schema
    r = Refresher(cols[:3], ["latency"])
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    r.follow(stream, str(tmp_path / "cp")).awaitTermination()
    whole = moments(trials(spark, sf), cols)
    assert r.last >= 1 and np.allclose(r.total.correlation(), whole.correlation(), atol=1e-9) and r.total.n == whole.n
    r.update(trials(spark, sf).select(*cols), r.last)  # delivered again
    assert r.total.n == whole.n and r.ranking(spark).count() > 0


def test_refresh_goes_on_with_a_new_driver(spark, sf, tmp_path):
    t = trials(spark, sf).select("mem", "log", "latency", "line")
    first = Refresher(["mem", "log"], ["latency"], str(tmp_path / "state"))
    assert first.restore(spark) == -1
    first.update(t.where("line = 1"), 0)
    first.update(t.where("line = 2"), 1)
    again = Refresher(["mem", "log"], ["latency"], str(tmp_path / "state"))
    assert again.restore(spark) == 1
    again.update(t.where("line = 2"), 1)  # delivered again
    again.update(t.where("line > 2"), 2)
    whole = moments(t, ["mem", "log", "latency"])
    assert again.total.n == whole.n and np.allclose(again.total.cross, whole.cross)


def test_rules_choose_by_size(spark, sf):
    t = trials(spark, sf)
    exact = t.groupBy("dbms").agg(rules.quantile(t, ["dbms"], "latency", 0.5).alias("q"))
    sketch = t.groupBy("dbms").agg(rules.quantile(t, ["dbms"], "latency", 0.5, limit=10).alias("q"))
    a, b = ({r["dbms"]: r["q"] for r in x.collect()} for x in (exact, sketch))
    assert all(abs(a[k] - b[k]) < 0.02 * a[k] for k in a)
    assert rules.hot_keys(t, ["dbms"], 0.1).count() == 3 and rules.hot_keys(t, ["trial_key"], 0.01).count() == 0
    got = {r["dbms"]: r["n"] for r in rules.salted_sum(t, ["dbms"], "latency").collect()}
    assert got == {r["dbms"]: r["count"] for r in t.groupBy("dbms").count().collect()}


def test_asof_join_takes_the_latest_before(spark):
    left = spark.createDataFrame([(1, 5), (1, 10), (2, 1)], "k int, ts int")
    right = spark.createDataFrame([(1, 4, "a"), (1, 10, "b"), (2, 2, "c")], "k int, ts int, v string")
    got = {(r["k"], r["ts"]): r["v"] for r in relational.asof_join(left, right, "k", "ts", "v").collect()}
    assert got == {(1, 5): "a", (1, 10): "b", (2, 1): None}
