"""The experiments: all ways to tune against each other on recorded and planted workloads, and a session on Spark itself.

A way's result is the configuration that it saw do best, judged without noise, so a
lucky reading doesn't count.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..fixtures import METRICS as TRIAL_METRICS
from ..fixtures import trials
from ..operators.baselines import METRIC_RULES, coordinate_tuner, iterate_advisor
from ..operators.measures import expert_share, improvement, time_breakdown
from ..sources.configs import staged
from ..targets.sparksql import SparkTarget
from ..targets.surface import METRICS, Surface
from .knowledge import Knowledge, PastWorkload
from .session import Recorded, TuningSession, past_trials

#: Planted stand-ins of the four kinds of workload: optimum of the main knob, and load.
WORKLOADS = {"key-value": (0.46, 1.0), "oltp": (0.62, 1.0), "wiki": (0.54, 1.4), "decision": (0.70, 1.8)}
WAYS = ("default", "preset", "script", "expert", "one_at_a_time", "random", "cold_start", "tuner")
#: Settings of a provider's preset and those an expert starts from (mem, log, disc, tax, flush); made up, as the surface is.
PRESET, EXPERT = (0.5, 0.25, 0.5, 0.0, 0.5), (0.5, 0.5, 0.2, 0.0, 0.2)


class Remembering:
    """A target that remembers what was run on it."""

    def run(self, x: np.ndarray, period: int) -> float:
        got = super().run(x, period)
        self.__dict__.setdefault("log", []).append((got, np.array(x, float)))
        return got


class Watched(Remembering, Surface):
    """A surface that remembers what was run on it."""


class WatchedTrials(Remembering, Recorded):
    """A workload's recorded configurations, read by their trials of the session (y, metrics) and judged by all of them."""

    def __init__(self, x: np.ndarray, y: np.ndarray, metrics: np.ndarray, judged: np.ndarray):
        super().__init__(x, y)
        self.seen, self.judged = metrics, judged

    def metrics(self, point: np.ndarray, period: int) -> np.ndarray:
        return self.seen[self.nearest(point)]

    def clean(self, point: np.ndarray) -> float:
        return float(self.judged[self.nearest(point)])

    def optimum(self) -> float:
        return float(self.judged.min())


def run_way(way: str, o: float, load: float, seed: int, periods: int) -> list[float]:
    """``run_on`` a planted surface; the past holds a workload like the target, never the target's own trials."""
    target = Watched(o, seed=seed, load=load)
    past = [past_trials(o + 0.03, 200, target, seed + 100, load)] + [past_trials(a, 200, target, seed + 200 + i, b) for i, (a, b) in enumerate(WORKLOADS.values()) if (a, b) != (o, load)] if way == "tuner" else []
    return run_on(target, METRICS, past, way, seed, periods)


def run_on(target: Watched | WatchedTrials, metrics: tuple[str, ...] | list[str], past: list[PastWorkload], way: str, seed: int, periods: int) -> list[float]:
    """Clean latency, after each period, of the configuration seen to do best so far; ways that take one step stay where they are.

    Without past workloads the tuner is a cold start.
    """
    names = target.names
    if way == "default":
        target.run(target.default, 0)
    elif way == "preset":
        target.run(np.array(PRESET[: len(names)]), 0)
    elif way == "script":
        observe = lambda s: dict(zip(metrics, target.metrics(np.array([s[n] for n in names]), 0), strict=True))
        settings, _ = iterate_advisor(dict(zip(names, target.default.tolist(), strict=True)), observe, [r for r in METRIC_RULES if r[2] in names])
        target.run(np.array([settings[n] for n in names]), 0)
    elif way in ("expert", "one_at_a_time"):
        start = np.array(EXPERT[: len(names)]) if way == "expert" else target.default
        coordinate_tuner(lambda x: target.run(x, 0), start, periods)
    elif way == "random":
        rng = np.random.default_rng(seed)
        for t in range(periods):
            target.run(rng.random(len(names)), t)
    elif way == "cold_start" or not past:
        TuningSession(target, n_init=10, seed=seed).run(periods)
    else:
        TuningSession(target, Knowledge(past, names), seed=seed).run(periods)
    best, out = (np.inf, None), []
    for got, x in target.log[:periods]:
        best = min(best, (got, target.clean(x)), key=lambda b: b[0])
        out.append(best[1])
    return out + out[-1:] * (periods - len(out))


def compare_ways(spark: SparkSession, ways: tuple[str, ...] = WAYS, seeds: tuple[int, ...] = (1, 2), periods: int = 20) -> DataFrame:
    """(group, method, seed, period, latency): every way on every workload, each session a task of its own."""
    plan = [(i, g, w, s, *WORKLOADS[g]) for i, (g, w, s) in enumerate((g, w, s) for g in WORKLOADS for w in ways for s in seeds)]
    rows = spark.createDataFrame(plan, "session int, group string, method string, seed int, o double, load double")

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        r = frame.iloc[0]
        got = run_way(r["method"], float(r["o"]), float(r["load"]), int(r["seed"]), periods)
        return pd.DataFrame({"group": r["group"], "method": r["method"], "seed": int(r["seed"]), "period": range(periods), "latency": got})

    return rows.repartition(len(plan), "session").groupBy("session").applyInPandas(one, "group string, method string, seed int, period int, latency double")


def compare_recorded(df: DataFrame, ways: tuple[str, ...] = WAYS, seeds: tuple[int, ...] = (1, 2), periods: int = 20) -> DataFrame:
    """(group, method, seed, period, latency): every way on every workload of the trials, each session a group of its own.

    A session reads the odd lines of its workload; the past is all trials of all other
    workloads. Trials enter as means of their configurations, so what a session takes is
    bounded by the levels of the knobs, whatever the number of trials. A workload without
    odd lines has no session.
    """
    spark, knobs = df.sparkSession, Recorded.names
    values = ["latency", *TRIAL_METRICS]
    odd = [F.avg(F.when(F.col("line") % 2 == 1, F.col(v))).alias(f"now_{v}") for v in values]
    cells = staged(df.groupBy("workload", *knobs).agg(*[F.avg(v).alias(v) for v in values], *odd))
    plan = spark.createDataFrame([(w, s) for w in ways for s in seeds], "method string, seed int")
    plan = cells.where("now_latency IS NOT NULL").select(F.col("workload").alias("group")).distinct().crossJoin(F.broadcast(plan))
    rows = cells.join(F.broadcast(plan), (F.col("group") == F.col("workload")) | (F.col("method") == "tuner"))  # a row per session

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        frame, r = frame.sort_values(["workload", *knobs]), frame.iloc[0]
        own = frame[frame["workload"] == r["group"]].dropna(subset="now_latency")
        past = [PastWorkload(w, g[knobs].to_numpy(float), g[TRIAL_METRICS].to_numpy(float), g["latency"].to_numpy(float)) for w, g in frame.groupby("workload") if w != r["group"]]
        target = WatchedTrials(own[knobs].to_numpy(float), own["now_latency"].to_numpy(float), own[[f"now_{m}" for m in TRIAL_METRICS]].to_numpy(float), own["latency"].to_numpy(float))
        got = run_on(target, TRIAL_METRICS, past, r["method"], int(r["seed"]), periods)
        return pd.DataFrame({"group": r["group"], "method": r["method"], "seed": int(r["seed"]), "period": range(periods), "latency": got})

    # by number, so that sessions, which are few rows and much work, are not put together in one task
    return rows.repartition(64, "group", "method", "seed").groupBy("group", "method", "seed").applyInPandas(one, "group string, method string, seed int, period int, latency double")


def efficacy(runs: DataFrame) -> DataFrame:
    """Last latency of each way averaged over seeds, percent better than the default, and share of the expert's throughput."""
    last = runs.groupBy("group", "method", "seed").agg(F.max_by("latency", "period").alias("latency")).groupBy("group", "method").agg(F.avg("latency").alias("value"))
    better = improvement(last, "default").select("group", "method", F.col("value").alias("latency"), "percent")
    share = expert_share(last.withColumn("value", 1 / F.col("value"))).select("group", "method", "share")
    return better.join(share, ["group", "method"])


def q_efficacy(spark, d):
    return efficacy(staged(compare_recorded(trials(spark, d)))).select("group", "method", *[F.round(c, 4).alias(c) for c in ("latency", "percent", "share")])


def q_tuner_vs_cold(spark, d):
    runs = compare_ways(spark, ("tuner", "cold_start"))
    return runs.groupBy("group", "method", "period").agg(F.round(F.avg("latency"), 4).alias("latency"))


def sweep(target: SparkTarget, n: int, seed: int) -> PastWorkload:
    """n random configurations run on the live target, as trials of a past workload."""
    x = np.random.default_rng(seed).random((n, len(target.names)))
    seen = [(target.run(v, i), target.metrics(v, i)) for i, v in enumerate(x)]
    return PastWorkload(target.group, x, np.array([m for _, m in seen]), np.array([y for y, _ in seen]))


def live_session(spark: SparkSession, sf_dir: str, group: str, past: tuple[str, ...], n: int = 6, periods: int = 5) -> DataFrame:
    """A session on Spark's own settings that maps by its internal metrics: seconds of each part of a period and what was installed."""
    target = SparkTarget(spark, sf_dir, group)
    known = Knowledge([sweep(SparkTarget(spark, sf_dir, g, target), n, k) for k, g in enumerate(past)], target.names)
    rows = TuningSession(target, known, seed=1).run(periods)
    out = [
        (group, int(r.period), float(t["total_time"]), float(t["reload"]), float(r.map_s), float(r.search_s), r.mapped, t["knobs"])
        for r, t in zip(rows.itertuples(), target.log, strict=True)
    ]
    return spark.createDataFrame(out, "system string, period int, execution double, reload double, mapping double, generation double, mapped string, knobs map<string,string>")


def q_live(spark, d):
    """Times differ from run to run."""
    return live_session(spark, d, "mixed", ("scan", "nested"))


def q_period_split(spark, d):
    """Measured average seconds of the parts of a period of a live session."""
    parts = ["execution", "reload", "mapping", "generation"]
    return time_breakdown(live_session(spark, d, "scan", ("mixed",), 3, 3).unpivot(["system"], parts, "part", "seconds"), parts)


QUERIES = {"efficacy_comparison": (q_efficacy, None), "tuner_vs_cold_start": (q_tuner_vs_cold, None), "spark_target_session": (q_live, None), "period_split": (q_period_split, None)}
