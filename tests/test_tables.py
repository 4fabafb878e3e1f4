"""Queries that once made their data up read the given tables, and equal their SQL there."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from knobwise.fixtures import trials
from knobwise.plans import experiments, session
from knobwise.queries import registered

NAMES = ["acquisition_variants", "advisor_effort", "advisor_static_rules", "baseline_default", "clamp_ranges", "cluster_representatives", "config_compare", "config_compare_preset", "discard_useless", "expected_improvement"]


@pytest.mark.parametrize("name", NAMES)
def test_query_follows_its_table(spark, sf, tmp_path, name):
    """On a folder with half of the rows the result is another one, and equals the SQL there as well."""
    tables = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")
    half = {"customer": "c_custkey % 2 = 0", "lineitem": "l_orderkey % 2 = 0"}
    for t in tables:
        spark.read.parquet(f"{sf}/{t}.parquet").where(half.get(t, "true")).coalesce(1).write.parquet(str(tmp_path / f"{t}.parquet"))
    f, sql = registered()[name]
    show = lambda rows: sorted((tuple(f"{x + 0.0:.6f}" if isinstance(x, float) else str(x) for x in r) for r in rows))
    got = {}
    for folder, files in ((sf, "{}.parquet"), (str(tmp_path), "{}.parquet/*.parquet")):
        con = duckdb.connect()
        for t in tables:
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{files.format(t)}'")
        df = f(spark, folder)
        got[folder] = show(df.collect())
        assert got[folder] == show(con.execute(f'SELECT {", ".join(chr(34) + c + chr(34) for c in df.columns)} FROM ({sql})').fetchall())
    assert got[sf] and got[sf] != got[str(tmp_path)]


def test_calibration_runs_on_the_trials_of_every_workload(spark, sf):
    t = trials(spark, sf).where("workload IN ('Brand#7', 'Brand#12')")
    got = session.recorded_sessions(t, ["history", "cold_start"], 12).toPandas()
    assert len(got) == 2 * 2 * 12
    least = {r["workload"]: r["least"] for r in t.where("line % 2 = 1").groupBy("workload", "config").agg(F.avg("latency").alias("v")).groupBy("workload").agg(F.min("v").alias("least")).collect()}
    for (w, _), g in got.sort_values("period").groupby(["workload", "method"]):
        best = g["best"] + least[w]  # regret of a recorded configuration
        assert (g["best"].diff().dropna() <= 1e-12).all() and (best >= least[w] - 1e-12).all() and (g["ei"] >= 0).all()
    plan = session.q_calibration(spark, sf)._jdf.queryExecution().analyzed().toString()
    assert "l_orderkey" in plan


def test_ways_are_compared_on_the_trials_of_every_workload(spark, sf):
    t, knobs = trials(spark, sf), session.Recorded.names
    names = ["Brand#7", "Brand#12", "Brand#20"]
    runs = experiments.compare_recorded(t.where(F.col("workload").isin(names)), seeds=(1,), periods=12).toPandas()
    assert len(runs) == len(names) * len(experiments.WAYS) * 12
    all_rows = t.where(F.col("workload").isin(names)).select("workload", "line", *knobs, "latency").toPandas()
    for w, rows in all_rows.groupby("workload"):
        judged, now = rows.groupby(knobs)["latency"].mean(), rows[rows["line"] % 2 == 1].groupby(knobs)["latency"].mean()
        x = np.array(now.index.tolist())
        near = lambda p: now.index[((x - p) ** 2).sum(axis=1).argmin()]  # noqa: E731, B023
        got = runs[runs["group"] == w].sort_values("period").groupby("method")["latency"].apply(list)
        assert got["default"] == pytest.approx([judged[near(session.Recorded.default)]] * 12)
        rng, best, want = np.random.default_rng(1), (np.inf, None), []
        for _ in range(12):
            c = near(rng.random(3))
            best = min(best, (now[c], judged[c]), key=lambda b: b[0])
            want.append(best[1])
        assert got["random"] == pytest.approx(want)
        ran = set(judged[now.index].round(9))
        assert all(round(v, 9) in ran for way in experiments.WAYS for v in got[way])


def test_efficacy_comparison_takes_all_workloads_of_the_trials(spark, sf):
    got = registered()["efficacy_comparison"][0](spark, sf).toPandas()
    names = {r["workload"] for r in trials(spark, sf).where("line % 2 = 1").select("workload").distinct().collect()}
    assert set(got["group"]) == names and len(got) == len(names) * len(experiments.WAYS)
    mean = got.groupby("method")["latency"].mean()
    assert mean["tuner"] < mean["default"] and mean["tuner"] < mean["preset"] and mean["tuner"] < mean["script"] and (got["share"] > 0).all()
