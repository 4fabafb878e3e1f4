"""The experiments: order of the ways to tune, the live target, sinks and executed mixtures."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from knobwise.fixtures import trials
from knobwise.plans import experiments
from knobwise.queries import registered
from knobwise.sources import repository
from knobwise.targets import sparksql
from knobwise.workloads import kv


def test_tuner_beats_cold_start_scripts_and_presets_and_nears_the_expert(spark):
    got = {(r["group"], r["method"]): r for r in experiments.efficacy(experiments.compare_ways(spark, seeds=(1,))).collect()}
    assert len(got) == len(experiments.WORKLOADS) * len(experiments.WAYS)
    for g in experiments.WORKLOADS:
        for way in ("default", "preset", "script", "one_at_a_time", "random", "cold_start"):
            assert got[g, "tuner"]["latency"] < got[g, way]["latency"]
        assert got[g, "tuner"]["share"] > 0.9 and got[g, "default"]["percent"] == 0 and got[g, "script"]["percent"] > 0


def test_history_finds_a_good_setting_in_fewer_periods():
    for o, load in experiments.WORKLOADS.values():
        tuner, cold = (experiments.run_way(w, o, load, 3, 12) for w in ("tuner", "cold_start"))
        assert np.mean(tuner) < np.mean(cold)


def test_printed_metrics_come_in_one_unit():
    assert sparksql.printed_number("total (min, med, max (stageId: taskId))\n1.5 KiB (0 B, 1 B, 2 B (stage 1.0: task 1))") == 1536
    assert sparksql.printed_number("1,234") == 1234 and sparksql.printed_number("2 s") == 2000
    assert sparksql.printed_number("") is None and sparksql.printed_number("none") is None


def test_live_session_installs_and_puts_back(spark, sf):
    before = {k: spark.conf.get(k, None) for k in sparksql.KNOBS}
    rows = experiments.live_session(spark, sf, "scan", ("mixed",), 3, 3).collect()
    assert [r["period"] for r in rows] == [0, 1, 2] and {r["mapped"] for r in rows} == {"mixed"}
    assert all(r["execution"] > 0 and set(r["knobs"]) == set(sparksql.KNOBS) for r in rows)
    assert before == {k: spark.conf.get(k, None) for k in sparksql.KNOBS}


def test_default_point_is_the_default_settings(spark, sf):
    target = sparksql.SparkTarget(spark, sf, "scan")
    assert target.settings(target.default) == sparksql.DEFAULTS and list(sparksql.DEFAULTS) == target.names


def test_a_limit_on_broadcasts_means_bytes_in_memory(spark, sf, monkeypatch):
    """Half of what the rows take in memory is more than their files take: they must not be broadcast under it."""
    ran, run = [], sparksql.run_text

    def watched(*a):
        df = run(*a)
        ran.append(df._jdf.queryExecution().executedPlan().toString())
        return df

    monkeypatch.setattr(sparksql, "run_text", watched)
    monkeypatch.setitem(sparksql.GROUPS, "one", (4,))
    before, rows = spark.conf.get(sparksql.GROWTH), spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey", "l_shipdate")
    width = 8 + rows._jdf.schema().defaultSize()
    for limit in (rows.count() * width // 2, rows.count() * width * 50):
        assert int(str(rows._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) < limit
        sparksql.run_trial(spark, sf, "one", {"spark.sql.adaptive.enabled": "false", "spark.sql.autoBroadcastJoinThreshold": limit})
    assert ["BroadcastExchange" in plan for plan in ran] == [False, True]
    assert spark.conf.get(sparksql.GROWTH) == before


def test_live_session_measures_its_tables_once(spark, sf, monkeypatch):
    """One pass over footers and schemas for all targets of a session; its queries are still all run, over the same tables."""
    measured, ran, growth, run = [], [], sparksql.growth_in_memory, sparksql.run_text
    monkeypatch.setattr(sparksql, "growth_in_memory", lambda *a: measured.append(a[1]) or growth(*a))
    monkeypatch.setattr(sparksql, "run_text", lambda *a: ran.append(a[2:]) or run(*a))
    experiments.live_session(spark, sf, "scan", ("mixed",), 2, 2)
    assert measured == [sf]
    assert [text for text, _ in ran] == [sparksql.TEXTS[f"tpch_q{q:02d}"] for q in (12, 13, 19) * 2 + (1, 6, 14, 15) * 2]
    assert all(schemas == {t: spark.read.parquet(f"{sf}/{t}.parquet").schema for t in sparksql.TABLES} for _, schemas in ran)
    one = sparksql.TEXTS["tpch_q13"]
    assert sorted(run(spark, sf, one, ran[0][1]).collect()) == sorted(run(spark, sf, one).collect())



@pytest.mark.parametrize("name", ["recommendation_json", "trials_bucketed", "udtf_lasso_path"])
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    f, sql = registered()[name]
    df = f(spark, sf)
    want = con.execute(f"SELECT {', '.join(df.columns)} FROM ({sql})").fetchall()
    got = [tuple(r) for r in df.collect()]
    assert len(got) == len(want) > 0
    for a, b in zip(sorted(got), sorted(want), strict=True):
        assert all(x == y or abs(x - y) < 1e-5 for x, y in zip(a, b, strict=True))


def test_bucketed_table_groups_without_exchange(spark, sf, tmp_path):
    t = repository.write_bucketed(trials(spark, sf).select("config", "latency"), "config", 4, "bucketed_test", str(tmp_path / "t"))
    plan = t.groupBy("config").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE bucketed_test")


def test_recommendations_keep_nulls_and_empty_tables(spark, tmp_path):
    best = spark.createDataFrame([("w", 0.5, None, 1.0)], "workload string, mem double, log double, latency double")
    got = repository.write_recommendations(best, ["mem", "log"], str(tmp_path / "a")).collect()
    assert got[0]["knobs"]["mem"] == 0.5 and got[0]["knobs"]["log"] is None
    assert repository.write_recommendations(best.where("false"), ["mem", "log"], str(tmp_path / "b")).count() == 0


def test_mixtures_run_all_their_operations(spark, sf):
    rows, keys = kv.rows_table(spark, sf), kv.key_stream(spark, 500, 100)
    assert len(rows.columns) == 11  # key and ten attributes
    ops = kv.operations(spark, keys, [(40, 20, 10, 10, 10, 10)])
    done = kv.run_mix(rows, ops)
    assert [op for op, _, _ in done] == sorted(kv.OPS) and sum(n for _, n, _ in done) == 500
    batches = spark.createDataFrame([(1, "read", 99, 1.0), (1, "scan", 1, 5.0), (2, "read", 50, 1.0), (2, "scan", 50, 4.0)], "mix int, op string, n long, seconds double")
    got = {r["mix"]: (r["ops"], round(r["throughput"], 4), r["p99"]) for r in kv.mix_measures(batches).collect()}
    assert got == {1: (100, 16.6667, 1.0), 2: (100, 20.0, 4.0)}
    assert kv.insert(rows, kv.with_derived(rows.select("key", "f1", "f2", "f3", "f4", "f5").withColumn("key", F.col("key") + 10**9))).count() == 2 * rows.count()
