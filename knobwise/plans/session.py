"""Tuning sessions: observe, map, recommend, install, and again.

A session is sequential by nature; many sessions run side by side, one per group of
``applyInPandas``. History is a small matrix per session: the repository's part for
it has been mapped and pruned before.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import trials
from ..operators.baselines import latin_hypercube_array
from ..operators.gp import recommend
from ..targets.surface import Surface
from .knowledge import Knowledge, PastWorkload
from .schedule import FixedKnobs, IncrementalKnobs


COLUMNS = ["period", "minutes", "knobs", "latency", "regret", "best", "ei", "map_s", "search_s", "mapped"]


@dataclass
class TuningSession:
    """One session against a target with ``names`` knobs in the unit box and a ``run`` method.

    ``history``: the past workload to learn from, or knowledge of all of them, which
    maps the session anew each period by the metrics seen so far (dynamic mapping).
    ``order`` ranks the knobs, by default as the knowledge does; those beyond the
    schedule's number keep their default.
    """

    target: Surface
    history: PastWorkload | Knowledge | None = None
    schedule: FixedKnobs | IncrementalKnobs = field(default_factory=lambda: FixedKnobs(99))
    order: list[int] | None = None
    n_init: int = 0
    minutes_per_period: float = 5.0
    seed: int = 0
    untried_noise: float = 1.0
    tried_noise: float = 0.1
    stop_below: float = 0.0

    def run(self, periods: int) -> pd.DataFrame:
        """Rows of COLUMNS."""
        d = len(self.target.names)
        order = self.order or (self.history.order if isinstance(self.history, Knowledge) else list(range(d)))
        low = self.target.optimum()
        x, y, seen, out = [], [], [], []
        first = latin_hypercube_array(self.n_init, d, self.seed) if self.n_init else None
        best = np.inf
        for t in range(periods):
            minutes = t * self.minutes_per_period
            k = min(d, self.schedule.at(max(0.0, minutes - self.n_init * self.minutes_per_period)))
            live = sorted(order[:k])
            began = time.perf_counter()
            past = self.history.match(np.array(x), np.array(seen)) if isinstance(self.history, Knowledge) else self.history
            mapped = time.perf_counter()
            ei = 0.0
            if first is not None and t < self.n_init:
                point = first[t]
            elif not x and past is None:
                point = self.target.default
            else:
                hx, hy = (past.x, past.y) if past is not None else (np.zeros((0, d)), np.zeros(0))
                ax, ay = np.vstack([hx, np.array(x).reshape(-1, d)]), np.concatenate([hy, y])
                tried = np.arange(len(ax)) >= len(hx)
                rec = recommend(ax[:, live], ay, tried, self.seed * 1000 + t, untried_noise=self.untried_noise, tried_noise=self.tried_noise)
                point = self.target.default.copy()
                point[live] = rec.point
                ei = rec.ei
                if self.stop_below and x and ei < self.stop_below:
                    break
            searched = time.perf_counter()
            x.append(point)
            y.append(self.target.run(point, t))
            seen.append(self.target.metrics(point, t))
            clean = self.target.clean(point)
            best = min(best, clean)
            out.append((t, minutes, k, y[-1], clean - low, best - low, ei, mapped - began, searched - mapped, past.name if past is not None else ""))
        return pd.DataFrame(out, columns=COLUMNS)


def past_trials(o: float, n: int, target: Surface, seed: int, load: float = 1.0) -> PastWorkload:
    """A random sweep of a workload with optimum o, with the metrics seen."""
    rng = np.random.default_rng(seed)
    x = rng.random((n, target.knobs))
    other = Surface(o, target.knobs, target.kind, target.noise, seed, load)
    return PastWorkload(f"{o:.2f}/{load:.2f}", x, np.array([other.metrics(v, i) for i, v in enumerate(x)]), np.array([other.run(v, i) for i, v in enumerate(x)]))


#: Ways to tune, as the experiments compare them.
METHODS = ("history", "dynamic", "static_wrong", "cold_start", "random", "fixed4", "fixed8", "fixed16", "incremental", "default")


def simulate(method: str, o: float, seed: int, periods: int = 25, knobs: int = 5, kind: str = "few", minutes: float = 5.0) -> pd.DataFrame:
    """One session of a method on a planted surface."""
    target = Surface(o, knobs, kind, seed=seed)
    own = past_trials(o, 200, target, seed + 100)
    wrong = past_trials((o + 0.3 - 0.2) % 0.6 + 0.2, 200, target, seed + 200)
    if method == "random":
        rng = np.random.default_rng(seed)
        rows, best, low = [], np.inf, target.optimum()
        for t in range(periods):
            v = target.clean(rng.random(knobs))
            best = min(best, v)
            rows.append((t, minutes * t, knobs, v, v - low, best - low, 0.0, 0.0, 0.0, ""))
        return pd.DataFrame(rows, columns=COLUMNS)
    if method == "default":
        v, low = target.clean(target.default), target.optimum()
        return pd.DataFrame([(t, minutes * t, 0, v, v - low, v - low, 0.0, 0.0, 0.0, "") for t in range(periods)], columns=COLUMNS)
    known = Knowledge([own, wrong, past_trials(0.34, 200, target, seed + 300, 1.4), past_trials(0.78, 200, target, seed + 400, 1.8)], target.names)
    plan = {
        "history": {"history": own}, "dynamic": {"history": known}, "static_wrong": {"history": wrong}, "cold_start": {"n_init": 10, "order": list(range(knobs))},
        "fixed4": {"history": own, "schedule": FixedKnobs(4)}, "fixed8": {"history": own, "schedule": FixedKnobs(8)}, "fixed16": {"history": own, "schedule": FixedKnobs(16)}, "incremental": {"history": own, "schedule": IncrementalKnobs(4, 2, 60)},
    }[method]
    return TuningSession(target, order=plan.pop("order", known.order), seed=seed, minutes_per_period=minutes, **plan).run(periods)


def run_sessions(spark: SparkSession, plan: list[tuple[str, float, int]], periods: int = 25, knobs: int = 5, kind: str = "few", minutes: float = 5.0) -> DataFrame:
    """Many sessions side by side: each (method, optimum, seed) is a group of its own task."""
    rows = spark.createDataFrame([(i, m, float(o), s) for i, (m, o, s) in enumerate(plan)], "session int, method string, o double, seed int")

    def one(group: pd.DataFrame) -> pd.DataFrame:
        r = group.iloc[0]
        out = simulate(r["method"], r["o"], int(r["seed"]), periods, knobs, kind, minutes)
        return out.assign(session=int(r["session"]), method=r["method"], o=r["o"], seed=int(r["seed"]))

    schema = "session int, method string, o double, seed int, period long, minutes double, knobs long, latency double, regret double, best double, ei double, map_s double, search_s double, mapped string"
    return rows.repartition(max(1, len(plan)), "session").groupBy("session").applyInPandas(lambda g: one(g)[[c.split()[0] for c in schema.split(", ")]], schema)


def q_session(spark, d):
    out = run_sessions(spark, [(m, 0.62, s) for m in ("history", "dynamic", "static_wrong", "cold_start", "random", "default") for s in (1, 2)], 20)
    return out.select("session", "method", "seed", "period", F.round("regret", 4).alias("regret"), F.round("best", 4).alias("best"))


def q_knob_counts(spark, d):
    """Fixed and growing numbers of knobs on a surface with 16 knobs, most of them active, over 15 hours of 30 periods."""
    out = run_sessions(spark, [(m, 0.62, 1) for m in ("fixed4", "fixed8", "fixed16", "incremental")], 30, 16, "many", 30.0)
    return out.groupBy("method").agg(F.round(F.min("best"), 4).alias("best"), F.max("knobs").alias("knobs"))


class Recorded:
    """A workload's recorded trials as a target: a point runs as the nearest configuration that was recorded."""

    names = ["mem", "log", "disc"]
    default = np.array([0.2, 0.2, 1.0])

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.x, self.y = x, y

    def nearest(self, point: np.ndarray) -> int:
        return int(((self.x - point) ** 2).sum(axis=1).argmin())

    def clean(self, point: np.ndarray) -> float:
        return float(self.y[self.nearest(point)])

    def run(self, point: np.ndarray, period: int) -> float:
        return float(self.y[self.nearest(point)])

    def metrics(self, point: np.ndarray, period: int) -> np.ndarray:
        """None: sessions here have their past given."""
        return np.zeros(0)

    def optimum(self) -> float:
        return float(self.y.min())


def recorded_sessions(df: DataFrame, methods: list[str], periods: int) -> DataFrame:
    """(workload, method, period, ei, best): every workload's session on the odd lines of its trials; with history it learns from all the even ones."""
    knobs = Recorded.names
    half = [F.avg(F.when(F.col("line") % 2 == r, F.col("latency"))) for r in (0, 1)]
    cells = df.groupBy("workload", *knobs).agg(half[0].alias("past"), half[1].alias("now")).withColumn("method", F.explode(F.array(*map(F.lit, methods))))
    columns = ["workload", "method", "period", "ei", "best"]

    def one(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(knobs)
        now, past = group.dropna(subset="now"), group.dropna(subset="past")
        method = group["method"].iloc[0]
        if now.empty or (method == "history" and past.empty):
            return pd.DataFrame(columns=columns)
        target = Recorded(now[knobs].to_numpy(float), now["now"].to_numpy(float))
        known = PastWorkload("past", past[knobs].to_numpy(float), np.zeros((len(past), 0)), past["past"].to_numpy(float))
        plan = {"history": {"history": known}, "cold_start": {"n_init": 10}}[method]
        out = TuningSession(target, seed=1, **plan).run(periods)
        return out.assign(workload=group["workload"].iloc[0], method=method)[columns]

    # by number, so that sessions, which are few rows and much work, are not put together in one task
    return cells.repartition(64, "workload", "method").groupBy("workload", "method").applyInPandas(one, "workload string, method string, period long, ei double, best double")


def q_calibration(spark, d):
    """Expected against realised improvement, per method: mean of both over all periods of a session on every workload's trials."""
    out = recorded_sessions(trials(spark, d), ["history", "cold_start"], 20)
    w = Window.partitionBy("workload", "method").orderBy("period")
    gain = out.withColumn("real", F.greatest(F.lag("best").over(w) - F.col("best"), F.lit(0.0))).where("real is not null")
    return gain.groupBy("method").agg(F.round(F.avg("ei"), 4).alias("expected"), F.round(F.avg("real"), 4).alias("realised"), F.count("*").alias("n"))


def q_generation_time(spark, d):
    """Seconds of mapping and of generating a configuration per period, averaged; the clock differs from run to run."""
    out = run_sessions(spark, [("dynamic", 0.62, 1), ("history", 0.62, 1)], 15)
    return out.groupBy("method").agg(F.round(F.avg("map_s"), 3).alias("mapping"), F.round(F.avg("search_s"), 3).alias("generation"))


QUERIES = {"ei_calibration": (q_calibration, None), "generation_time": (q_generation_time, None), "tuning_session": (q_session, None), "knob_count_study": (q_knob_counts, None)}
