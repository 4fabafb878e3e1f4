"""Gaussian-process regression with a noise of its own for each point, expected improvement, and search on its surface."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import TRIALS, WITH_TRIALS, trials
from ..functions.scalar import CDF_B, CDF_P, INV_ROOT_2PI, normal_cdf, normal_cdf_sql, normal_pdf, uniform
from .collect import RANGES, random_sweep


def kernel(a: np.ndarray, b: np.ndarray, scale: np.ndarray, variance: float = 1.0, kind: str = "se") -> np.ndarray:
    """Squared exponential (``se``) or Matern 5/2 (``matern``) with a length scale per knob."""
    d2 = np.maximum((((a / scale) ** 2).sum(axis=1)[:, None] + ((b / scale) ** 2).sum(axis=1) - 2 * (a / scale) @ (b / scale).T), 0)
    if kind == "se":
        return variance * np.exp(-0.5 * d2)
    r = np.sqrt(5 * d2)
    return variance * (1 + r + r * r / 3) * np.exp(-r)


def kernel_slope(a: np.ndarray, b: np.ndarray, scale: np.ndarray, variance: float = 1.0, kind: str = "se") -> np.ndarray:
    """What multiplies (b - a) / scale^2 in the kernel's gradient by a."""
    if kind == "se":
        return kernel(a, b, scale, variance)
    d2 = np.maximum((((a / scale) ** 2).sum(axis=1)[:, None] + ((b / scale) ** 2).sum(axis=1) - 2 * (a / scale) @ (b / scale).T), 0)
    r = np.sqrt(5 * d2)
    return variance * 5 / 3 * (1 + r) * np.exp(-r)


class Posterior:
    """Factorised covariance of the points seen; predictions of mean and deviation."""

    def __init__(self, x: np.ndarray, y: np.ndarray, noise: np.ndarray, scale: np.ndarray | float = 0.5, variance: float = 1.0, kind: str = "se"):
        self.x, self.y, self.kind, self.variance = x, y, kind, variance
        self.scale = np.broadcast_to(np.asarray(scale, float), (x.shape[1],)).copy()
        cov = kernel(x, x, self.scale, variance, kind) + np.diag(noise)
        jitter = 1e-10
        while True:
            try:
                self.lower = np.linalg.cholesky(cov + jitter * np.eye(len(x)))
                break
            except np.linalg.LinAlgError:
                jitter *= 10
        # inverted once, so that a prediction costs the square of the points only
        self.inverse = np.linalg.inv(self.lower)
        self.alpha = self.inverse.T @ (self.inverse @ y)

    def predict(self, z: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        k = kernel(z, self.x, self.scale, self.variance, self.kind)
        v = self.inverse @ k.T
        return k @ self.alpha, np.sqrt(np.maximum(self.variance - (v**2).sum(axis=0), 0))

    def log_likelihood(self) -> float:
        return float(-0.5 * self.y @ self.alpha - np.log(np.diag(self.lower)).sum() - 0.5 * len(self.y) * np.log(2 * np.pi))

    def gradient(self, z: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Mean, deviation and their gradients at each row of z."""
        k = kernel(z, self.x, self.scale, self.variance, self.kind)
        v = self.inverse.T @ (self.inverse @ k.T)
        sd = np.sqrt(np.maximum(self.variance - (k.T * v).sum(axis=0), 1e-12))
        diff = -(z[:, None] - self.x) / self.scale**2
        dk = diff * kernel_slope(z, self.x, self.scale, self.variance, self.kind)[:, :, None]
        return k @ self.alpha, sd, np.einsum("imd,m->id", dk, self.alpha), -np.einsum("imd,mi->id", dk, v) / sd[:, None]


def fit_scale(x: np.ndarray, y: np.ndarray, noise: np.ndarray, choices: tuple[float, ...] = (0.2, 0.35, 0.6, 1.0, 2.0), kind: str = "se") -> np.ndarray:
    """Length scales by marginal likelihood: one for all knobs, then each in turn."""
    rank = lambda s: Posterior(x, y, noise, s, kind=kind).log_likelihood()
    best = np.full(x.shape[1], max(choices, key=rank))
    for k in range(x.shape[1]):
        tries = [np.concatenate([best[:k], [c], best[k + 1 :]]) for c in choices]
        best = max(tries, key=rank)
    return best


def noise_vector(tried: np.ndarray, untried_noise: float = 1.0, tried_noise: float = 0.1) -> np.ndarray:
    """Larger noise for points that only the mapped workload has, smaller for those of this session."""
    return np.where(tried, tried_noise, untried_noise)


def ei_numpy(mean: np.ndarray, sd: np.ndarray, best: float) -> np.ndarray:
    """Expected improvement when minimising."""
    z = (best - mean) / np.maximum(sd, 1e-12)
    t = 1 / (1 + CDF_P * np.abs(z))
    pdf = INV_ROOT_2PI * np.exp(-z * z / 2)
    tail = pdf * sum(b * t ** (i + 1) for i, b in enumerate(CDF_B))
    cdf = np.where(z >= 0, 1 - tail, tail)
    return np.where(sd > 0, np.maximum(sd * (z * cdf + pdf), 0), np.maximum(best - mean, 0))


def expected_improvement(mean: Column, sd: Column, best: Column, minimise: bool = True) -> Column:
    """The same as a native column; 0 without uncertainty."""
    gain = best - mean if minimise else mean - best
    z = gain / F.when(sd > 0, sd)
    return F.when(sd > 0, sd * (z * normal_cdf(z) + normal_pdf(z))).otherwise(F.lit(0.0))


def acquisitions(df: DataFrame, beta: float = 2.0) -> DataFrame:
    """All surfaces on rows (mean, sd, best): improvement, pure exploitation, pure exploration, confidence bound; and which part of the improvement is exploration."""
    ei = expected_improvement(F.col("mean"), F.col("sd"), F.col("best"))
    z = (F.col("best") - F.col("mean")) / F.when(F.col("sd") > 0, F.col("sd"))
    share = F.coalesce(F.try_divide(F.col("sd") * normal_pdf(z), ei), F.lit(0.0))
    return df.withColumns({"ei": ei, "exploit": -F.col("mean"), "explore": F.col("sd"), "bound": -(F.col("mean") - F.lit(beta) * F.col("sd")), "kind": F.when(share > 1, "explore").otherwise("exploit")})


def ascend(gp: Posterior, best: float, start: np.ndarray, steps: int = 100, tol: float = 1e-5, rate: float = 0.1) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Local optima of expected improvement from all starts at once: (points, values, steps taken).

    Gradient steps with a backtracking rate per start inside the unit box; a start
    rests once a step gains less than tol, or after the step limit.
    """
    z = start.copy()
    value = ei_numpy(*gp.predict(z), best)
    pace = np.full(len(z), rate)
    live, used = np.ones(len(z), bool), np.zeros(len(z), int)
    for _ in range(steps):
        if not live.any():
            break
        i = np.flatnonzero(live)
        mean, sd, dm, ds = gp.gradient(z[i])
        u = (best - mean) / sd
        t = 1 / (1 + CDF_P * np.abs(u))
        pdf = INV_ROOT_2PI * np.exp(-u * u / 2)
        tail = pdf * sum(b * t ** (j + 1) for j, b in enumerate(CDF_B))
        g = -dm * np.where(u >= 0, 1 - tail, tail)[:, None] + ds * pdf[:, None]
        size = np.linalg.norm(g, axis=1, keepdims=True)
        new = np.clip(z[i] + pace[i, None] * g / np.maximum(size, 1e-300), 0, 1)
        got = ei_numpy(*gp.predict(new), best)
        up = got > value[i]
        gain = got - value[i]
        z[i[up]], value[i[up]] = new[up], got[up]
        pace[i] = np.where(up, pace[i] * 1.2, pace[i] / 2)
        used[i] += 1
        live[i] = (pace[i] > 1e-4) & ~(up & (gain < tol * np.maximum(1e-12, got)))
    return z, value, used


def optimise(starts: DataFrame, gp: Posterior, best: float, knobs: list[str], steps: int = 100, tasks: int = 8) -> DataFrame:
    """Searches of many starts in parallel: the factorised process (the square of the distinct configurations) is broadcast, starts are dealt out, and each task climbs its share together."""
    held = starts.sparkSession.sparkContext.broadcast(gp)

    def climb(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = held.value
        for batch in batches:
            if not batch.num_rows:
                continue
            z, value, used = ascend(own, best, np.column_stack([batch.column(k).to_numpy() for k in knobs]), steps)
            yield pa.RecordBatch.from_arrays([batch.column("start"), *[pa.array(z[:, i].copy()) for i in range(len(knobs))], pa.array(value), pa.array(used)], ["start", *knobs, "ei", "steps"])

    kind = "start long, " + ", ".join(f"{k} double" for k in knobs) + ", ei double, steps long"
    return starts.select("start", *knobs).repartition(tasks).mapInArrow(climb, kind)


@dataclass
class Recommendation:
    """The next configuration in the unit box, its expected improvement, and what the model says of it."""

    point: np.ndarray
    ei: float
    mean: float
    sd: float
    mapped: str | None = None
    kind: str = "exploit"
    relative: float = 0.0


def recommend(x: np.ndarray, y: np.ndarray, tried: np.ndarray, seed: int, n_best: int = 3, ratio: int = 10, untried_noise: float = 1.0, tried_noise: float = 0.1, scale=0.5, snap=None) -> Recommendation:
    """One step on arrays: standardize the target, fit, climb from the best points and ten times as many random ones, take the best.

    All points are learnt from. Repeats of a configuration enter as their mean with the
    noise divided by their number, which gives the same posterior as one by one; memory
    grows with the square of the distinct configurations. Without a scale, length
    scales are chosen by marginal likelihood.
    """
    m, s = y.mean(), max(float(y.std()), 1e-9)
    z = (y - m) / s
    points, at, n = np.unique(np.column_stack([x, tried]), axis=0, return_inverse=True, return_counts=True)
    means, noise = np.bincount(at.ravel(), z) / n, noise_vector(points[:, -1] > 0, untried_noise, tried_noise) / n
    gp = Posterior(points[:, :-1], means, noise, fit_scale(points[:, :-1], means, noise) if scale is None else scale)
    best = float(z[tried].min()) if tried.any() else float(z.min())
    rng = np.random.default_rng(seed)
    pool = x[tried] if tried.any() else x
    top = pool[np.argsort(z[tried] if tried.any() else z, kind="stable")[:n_best]]
    starts = np.vstack([top, rng.random((ratio * len(top), x.shape[1]))])
    points, values, _ = ascend(gp, best, starts)
    if snap is not None:
        points = snap(points)
        values = ei_numpy(*gp.predict(points), best)
    k = int(values.argmax())
    mean, sd = gp.predict(points[k : k + 1])
    u = (best - mean[0]) / max(sd[0], 1e-12)
    explore = sd[0] * INV_ROOT_2PI * np.exp(-u * u / 2) > max(values[k], 1e-300)
    return Recommendation(points[k], float(values[k] * s), float(mean[0] * s + m), float(sd[0] * s), kind="explore" if explore else "exploit", relative=float(values[k] * s / max(abs(best * s + m), 1e-12)))


def gp_training(history: DataFrame, target: DataFrame, key: list[str]) -> DataFrame:
    """Trials of the mapped workload and of the target; a configuration that the target has tried replaces the mapped one."""
    return history.join(target.select(*key).distinct(), key, "left_anti").withColumn("tried", F.lit(False)).unionByName(target.withColumn("tried", F.lit(True)))


def feasible(df: DataFrame, weights: dict[str, float], capacity: float) -> DataFrame:
    """Configurations whose memory knobs together stay within the capacity."""
    return df.where(sum((F.col(k) * F.lit(w) for k, w in weights.items()), F.lit(0.0)) <= F.lit(capacity))


#: One process per workload of a system; a configuration of it is named by these.
GROUP = ["dbms", "version", "hardware", "workload"]
XYZ = ["mem", "log", "disc"]


def _split(spark, d):
    """Every workload of every system: even lines stand for the history it was mapped to, odd ones for its own session."""
    t = trials(spark, d)
    per = lambda f: t.where(f).groupBy(*GROUP, "config", *XYZ).agg(F.round(F.percentile("latency", 0.5), 9).alias("latency"))
    return per("line % 2 = 0"), per("line % 2 = 1")


def _training(spark, d):
    return gp_training(*_split(spark, d), [*GROUP, "config"])


_G = ", ".join(GROUP)
_SETS = f"""WITH {TRIALS}, a AS (SELECT {_G}, config, mem, log, disc, line % 2 = 1 AS tried, round(quantile_cont(latency, 0.5), 9) AS latency FROM trials GROUP BY {_G}, config, mem, log, disc, line % 2 = 1),
t AS (SELECT * FROM a WHERE tried), g AS (SELECT a.* FROM a LEFT JOIN t USING ({_G}, config) WHERE a.tried OR t.latency IS NULL)"""


def q_training(spark, d):
    return _training(spark, d).select(*GROUP, "config", F.round("latency", 5).alias("latency"), "tried")


def scaled_by_group(df: DataFrame, cols: list[str], keys: list[str]) -> DataFrame:
    """Mean 0 and deviation 1 within each group; a column without spread becomes 0. The moments are a row per group."""
    m = df.groupBy(*keys).agg(*[f(c).alias(f"__{n}_{c}") for c in cols for n, f in (("m", F.avg), ("s", F.stddev_pop))])
    z = {c: F.when(F.col(f"__s_{c}") > 1e-9, (F.col(c) - F.col(f"__m_{c}")) / F.col(f"__s_{c}")).otherwise(F.lit(0.0)) for c in cols}
    return df.join(m, keys).withColumns(z).select(*df.columns)


def q_inputs(spark, d):
    z = scaled_by_group(_training(spark, d), [*XYZ, "latency"], GROUP)
    return z.select(*GROUP, "config", *[(F.round(c, 4) + F.lit(0.0)).alias(c) for c in (*XYZ, "latency")])


def q_noise(spark, d):
    return _training(spark, d).withColumn("noise", F.when(F.col("tried"), 0.1).otherwise(1.0)).groupBy(*GROUP, "tried").agg(F.count("*").alias("n"), F.round(F.sum("noise"), 4).alias("noise"))


def q_two_point(spark, d):
    gp = Posterior(np.array([[0.2], [0.8]]), np.array([1.0, -1.0]), np.array([0.1, 0.3]), 0.5)
    z = np.arange(11) / 10
    mean, sd = gp.predict(z[:, None])
    return spark.createDataFrame([(i, round(float(m), 6), round(float(s), 6)) for i, (m, s) in enumerate(zip(mean, sd, strict=True))], "i int, mean double, sd double")


def _ei_frame(spark, d):
    """Every workload's configurations: mean and deviation of the even lines (its past), best mean of the odd ones (its session)."""
    past = [F.when(F.col("line") % 2 == r, F.col("latency")) for r in (0, 1)]
    cells = trials(spark, d).groupBy("workload", "config").agg(F.round(F.avg(past[0]), 9).alias("mean"), F.round(F.stddev_pop(past[0]), 9).alias("sd"), F.round(F.avg(past[1]), 9).alias("seen"))
    return cells.withColumn("best", F.min("seen").over(Window.partitionBy("workload"))).where("mean IS NOT NULL AND best IS NOT NULL").drop("seen")


_EI = f"""{TRIALS}, c AS (SELECT workload, config, round(avg(latency) FILTER (line % 2 = 0), 9) AS mean, round(stddev_pop(latency) FILTER (line % 2 = 0), 9) AS sd, round(avg(latency) FILTER (line % 2 = 1), 9) AS seen FROM trials GROUP BY 1, 2),
e AS (SELECT workload, config, mean, sd, min(seen) OVER (PARTITION BY workload) AS best FROM c), z AS (SELECT *, (best - mean) / nullif(sd, 0) AS z FROM e WHERE mean IS NOT NULL AND best IS NOT NULL)"""
_EI_VALUE = f"coalesce(sd * (z * {normal_cdf_sql('z')} + {INV_ROOT_2PI} * exp(-z * z / 2)), 0)"


def search_groups(train: DataFrame, keys: list[str], knobs: list[str], starts: int, seed: int, top: int, steps: int = 40) -> DataFrame:
    """The best ``top`` searched configurations of every group, each by a process over all of the group's trials (distinct configurations, memory of their square)."""
    kinds = {f.name: f.dataType.simpleString() for f in train.schema.fields}
    sweep = np.random.default_rng(seed).random((starts, len(knobs)))

    def search(df: pd.DataFrame) -> pd.DataFrame:
        df = df.sort_values("config")
        y = df["latency"].to_numpy()
        z = (y - y.mean()) / max(float(y.std()), 1e-9)
        own = df["tried"].to_numpy().astype(bool)
        found, value, _ = ascend(Posterior(df[knobs].to_numpy(float), z, noise_vector(own)), float(z[own].min() if own.any() else z.min()), sweep, steps)
        best = np.lexsort((np.arange(starts), -value))[:top]
        out = pd.DataFrame({**{k: df[k].iloc[0] for k in keys}, "start": best})
        return out.assign(**{k: found[best, i] for i, k in enumerate(knobs)}, ei=value[best])

    schema = ", ".join([*(f"{k} {kinds[k]}" for k in keys), "start long", *(f"{k} double" for k in knobs), "ei double"])
    return train.groupBy(*keys).applyInPandas(search, schema)


def q_candidates(spark, d):
    """For every workload of every system, five configurations of most expected improvement out of 16 searches."""
    return search_groups(_training(spark, d), GROUP, XYZ, 16, 5, 5)


def start_points(session: DataFrame, knobs: list[str], n_best: int, ratio: int, seed: int, keys: list[str]) -> DataFrame:
    """Per group the best completed configurations, and ``ratio`` random ones for each."""
    w = Window.partitionBy(*keys).orderBy("latency", "config")
    best = session.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= n_best).select(*keys, *knobs, F.lit("best").alias("origin"))
    sweep = random_sweep(session.sparkSession, {k: RANGES[k] for k in knobs}, n_best * ratio, seed).select(*knobs, F.lit("random").alias("origin"))
    return best.unionByName(session.select(*keys).distinct().crossJoin(F.broadcast(sweep)))  # n_best * ratio rows


def q_starts(spark, d):
    _, t = _split(spark, d)
    s = start_points(t, XYZ, 3, 10, 5, GROUP)
    return s.groupBy(*GROUP, "origin").agg(F.count("*").alias("n"), *[F.round(F.sum(k), 5).alias(k) for k in XYZ])


def _sweep_sql(n, seed, knobs):


    return "SELECT " + ", ".join(f"{RANGES[k][0]} + {RANGES[k][1] - RANGES[k][0]} * {uniform(f'concat_ws({chr(39)}|{chr(39)}, {seed}, {chr(39)}{k}{chr(39)}, i)', False)} AS {k}" for k in knobs) + f" FROM range({n}) r(i)"


def q_descent(spark, d):
    """Gradient descent on a quadratic bowl, as rounds of one column expression per step."""
    rows = spark.createDataFrame([(0, 3.0, -2.0), (1, -1.0, 4.0), (2, 0.5, 0.5)], "start int, x double, y double")
    step = lambda s, _: F.struct((s["x"] - 0.1 * 2 * (s["x"] - 1)).alias("x"), (s["y"] - 0.1 * 6 * (s["y"] + 0.5)).alias("y"))
    end = F.aggregate(F.sequence(F.lit(1), F.lit(40)), F.struct("x", "y"), step)
    return rows.select("start", F.round(end["x"], 6).alias("x"), F.round(end["y"], 6).alias("y"))


_DESCENT = """WITH RECURSIVE g(start, k, x, y) AS (SELECT * FROM (VALUES (0, 0, 3.0::DOUBLE, -2.0::DOUBLE), (1, 0, -1.0, 4.0), (2, 0, 0.5, 0.5)) UNION ALL SELECT start, k + 1, x - 0.1 * 2 * (x - 1), y - 0.1 * 6 * (y + 0.5) FROM g WHERE k < 40)
SELECT CAST(start AS INT) AS start, round(x, 6) AS x, round(y, 6) AS y FROM g WHERE k = 40"""
_TWO = """WITH k AS (SELECT exp(-0.5 * power(0.6 / 0.5, 2)) AS c), z AS (SELECT i, exp(-0.5 * power((i / 10.0 - 0.2) / 0.5, 2)) AS a, exp(-0.5 * power((i / 10.0 - 0.8) / 0.5, 2)) AS b, c, 1.1 * 1.3 - c * c AS det FROM range(11) r(i), k)
SELECT CAST(i AS INT) AS i, round((a * (1.3 + c) - b * (c + 1.1)) / det, 6) AS mean, round(sqrt(1 - (a * a * 1.3 - 2 * a * b * c + b * b * 1.1) / det), 6) AS sd FROM z"""

QUERIES = {
    "gp_training_set": (q_training, f"{_SETS} SELECT {_G}, config, round(latency, 5) AS latency, tried FROM g"),
    "gp_inputs": (
        q_inputs,
        f"{_SETS} SELECT {_G}, config, " + ", ".join(f"CASE WHEN stddev_pop({c}) OVER w > 1e-9 THEN round(({c} - avg({c}) OVER w) / stddev_pop({c}) OVER w, 4) + 0.0::DOUBLE ELSE 0.0::DOUBLE END AS {c}" for c in (*XYZ, "latency")) + f" FROM g WINDOW w AS (PARTITION BY {_G})",
    ),
    "gp_noise": (q_noise, f"{_SETS} SELECT {_G}, tried, count(*) AS n, round(sum(CASE WHEN tried THEN 0.1 ELSE 1.0 END), 4)::DOUBLE AS noise FROM g GROUP BY {_G}, tried"),
    "gp_two_point": (q_two_point, _TWO),
    "expected_improvement": (lambda s, d: _ei_frame(s, d).select("workload", "config", F.round(expected_improvement(F.col("mean"), F.col("sd"), F.col("best")), 6).alias("ei")), f"WITH {_EI} SELECT workload, config, round({_EI_VALUE}, 6) AS ei FROM z"),
    "acquisition_variants": (
        lambda s, d: acquisitions(_ei_frame(s, d)).select("workload", "config", F.round("ei", 6).alias("ei"), F.round("exploit", 6).alias("exploit"), F.round("explore", 6).alias("explore"), F.round("bound", 6).alias("bound"), "kind"),
        f"WITH {_EI}, v AS (SELECT *, {_EI_VALUE} AS ei FROM z) SELECT workload, config, round(ei, 6) AS ei, round(-mean, 6) AS exploit, round(sd, 6) AS explore, round(-(mean - 2 * sd), 6) AS bound, CASE WHEN coalesce(sd * {INV_ROOT_2PI} * exp(-z * z / 2) / nullif(ei, 0), 0) > 1 THEN 'explore' ELSE 'exploit' END AS kind FROM v",
    ),
    "start_points": (
        q_starts,
        f"{_SETS}, b AS (SELECT {_G}, mem, log, disc, 'best' AS origin FROM t QUALIFY row_number() OVER (PARTITION BY {_G} ORDER BY latency, config) <= 3), r AS ({_sweep_sql(30, 5, XYZ)}), u AS (SELECT * FROM b UNION ALL SELECT k.*, r.*, 'random' FROM (SELECT DISTINCT {_G} FROM t) k, r) SELECT {_G}, origin, count(*) AS n, round(sum(mem), 5) AS mem, round(sum(log), 5) AS log, round(sum(disc), 5) AS disc FROM u GROUP BY {_G}, origin",
    ),
    "gradient_descent_quadratic": (q_descent, _DESCENT),
    "gp_search": (lambda s, d: q_candidates(s, d).select(*GROUP, "start", *[F.round(k, 3).alias(k) for k in ("mem", "log", "disc")], F.round("ei", 5).alias("ei")), None),
    "best_candidate": (
        lambda s, d: trials(s, d).groupBy("workload").agg(F.min(F.struct(F.round("latency", 9).alias("latency"), "trial_key", "config")).alias("b")).select("workload", "b.config", F.round("b.latency", 6).alias("latency")),
        f"{WITH_TRIALS} SELECT workload, config, round(latency, 6) AS latency FROM trials QUALIFY row_number() OVER (PARTITION BY workload ORDER BY round(latency, 9), trial_key, config) = 1",
    ),
    "feasible_configs": (
        lambda s, d: feasible(trials(s, d), {"mem": 1.0, "log": 0.6}, 1.1).groupBy("mem_l", "log_l").agg(F.count("*").alias("n")),
        f"{WITH_TRIALS} SELECT mem_l, log_l, count(*) AS n FROM trials WHERE 0.0 + mem * 1.0 + log * 0.6 <= 1.1 GROUP BY 1, 2",
    ),
}
