"""k-means: on a few points on the driver, on many points in Spark, and rules for the number of clusters."""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..fixtures import table


def _u(*parts: object) -> float:
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:8], 16) / 2**32


def seed_centres(x: np.ndarray, k: int, init: str = "plus", seed: int = 0) -> np.ndarray:
    """First centres: ``plus`` draws by squared distance, ``farthest`` takes the farthest point each time."""
    first = int(np.argmin(((x - x.mean(axis=0)) ** 2).sum(axis=1))) if init == "farthest" else int(_u(seed, k, 0) * len(x))
    at = [first]
    while len(at) < k:
        d = ((x[:, None] - x[at]) ** 2).sum(axis=2).min(axis=1)
        if init == "farthest" or d.sum() <= 0:
            at.append(int(d.argmax()))
        else:
            at.append(int(min(np.searchsorted(np.cumsum(d) / d.sum(), _u(seed, k, len(at)), side="right"), len(x) - 1)))
    return x[at].astype(float)


def fit_kmeans(x: np.ndarray, k: int, init: str = "plus", seed: int = 0, iters: int = 100, restarts: int = 8, centres: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, float]:
    """(centres, labels, inertia) of the best of several starts; an empty cluster takes the farthest point."""
    best = None
    for r in range(1 if centres is not None or init == "farthest" else restarts):
        c = centres.copy() if centres is not None else seed_centres(x, k, init, seed + r)
        for _ in range(iters):
            d = ((x[:, None] - c) ** 2).sum(axis=2)
            label = d.argmin(axis=1)
            new = c.copy()
            for j in range(k):
                new[j] = x[label == j].mean(axis=0) if (label == j).any() else x[d.min(axis=1).argmax()]
            if np.allclose(new, c, atol=1e-12):
                break
            c = new
        d = ((x[:, None] - c) ** 2).sum(axis=2)
        found = (c, d.argmin(axis=1), float(d.min(axis=1).sum()))
        if best is None or found[2] < best[2] - 1e-12:
            best = found
    return best


def silhouette(x: np.ndarray, label: np.ndarray) -> float:
    d = np.sqrt(((x[:, None] - x) ** 2).sum(axis=2))
    out = []
    for i in range(len(x)):
        same = (label == label[i]) & (np.arange(len(x)) != i)
        if not same.any():
            out.append(0.0)
            continue
        a = d[i, same].mean()
        b = min(d[i, label == j].mean() for j in set(label.tolist()) if j != label[i])
        out.append((b - a) / max(a, b, 1e-300))
    return float(np.mean(out))


def distortion_ratios(inertia: dict[int, float], dim: int) -> dict[int, float]:
    """The published distortion-ratio statistic: S(k) over its value for uniform data; least at the number of clusters.

    Once what is left is below a thousandth of the whole, splitting noise says nothing: the ratio is 1 from there.
    """
    out, weight, floor = {1: 1.0}, 1.0, 1e-3 * inertia.get(1, 0.0)
    for k in sorted(inertia):
        if k == 1:
            continue
        weight = 1 - 3 / (4 * dim) if k == 2 else weight + (1 - weight) / 6
        before = inertia[k - 1]
        out[k] = inertia[k] / (weight * before) if before > max(floor, 1e-12) else 1.0
    return out


def gap_values(x: np.ndarray, kmax: int, references: int = 10, seed: int = 0) -> dict[int, tuple[float, float]]:
    """k to (gap, its deviation): log inertia of uniform reference sets less that of the data."""
    lo, hi = x.min(axis=0), x.max(axis=0)
    rng = np.random.default_rng(seed)
    sets = [lo + (hi - lo) * rng.random(x.shape) for _ in range(references)]
    out = {}
    for k in range(1, kmax + 1):
        own = np.log(max(fit_kmeans(x, k, restarts=4)[2], 1e-12))
        ref = np.array([np.log(max(fit_kmeans(s, k, restarts=2)[2], 1e-12)) for s in sets])
        out[k] = (float(ref.mean() - own), float(ref.std() * np.sqrt(1 + 1 / references)))
    return out


def choose_k(x: np.ndarray, kmax: int, rule: str = "distortion") -> int:
    """Number of clusters without anybody looking at a plot: ``distortion``, ``silhouette``, ``elbow`` or ``gap`` (scanned from 2, largest rise)."""
    kmax = max(1, min(kmax, len(x)))
    if kmax < 3:
        return kmax
    if rule == "gap":
        g = gap_values(x, kmax)
        return max(range(2, kmax + 1), key=lambda k: g[k][0] - g[k - 1][0])
    fits = {k: fit_kmeans(x, k) for k in range(1, kmax + 1)}
    inertia = {k: f[2] for k, f in fits.items()}
    if rule == "distortion":
        s = distortion_ratios(inertia, x.shape[1])
        return min(s, key=lambda k: (s[k], k))
    if rule == "silhouette":
        return max(range(2, kmax + 1), key=lambda k: (round(silhouette(x, fits[k][1]), 9), -k) if k < len(x) else (-1.0, -k))
    if rule == "elbow":
        return max(range(2, kmax), key=lambda k: inertia[k - 1] - 2 * inertia[k] + inertia[k + 1])
    raise ValueError(rule)


def choose_k_parallel(points: DataFrame, kmax: int) -> DataFrame:
    """(k, inertia): one fit per k in a task of its own. The points (metrics, so few) are sent along with each k."""
    spark = points.sparkSession
    x = np.array([r[0] for r in points.select("loading").collect()])
    held = spark.sparkContext.broadcast(x)

    def fit(rows: pd.DataFrame) -> pd.DataFrame:
        k = int(rows["k"].iloc[0])
        return pd.DataFrame({"k": [k], "inertia": [fit_kmeans(held.value, k)[2]]})

    return spark.range(1, kmax + 1).select(F.col("id").cast("int").alias("k")).groupBy("k").applyInPandas(fit, "k int, inertia double")


def distance2(a, b):
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v)


def assign(points: DataFrame, centres: DataFrame, key: str, vec: str) -> DataFrame:
    """Nearest centre of each point: the centres, few by their nature, come along as one broadcast array, so a point stays one row."""
    packed = centres.agg(F.array_sort(F.collect_list(F.struct("cluster", "centre"))).alias("__c"))
    near = F.array_min(F.transform("__c", lambda c: F.struct(distance2(F.col(vec), c["centre"]).alias("d2"), c["cluster"].alias("cluster"))))
    return points.crossJoin(F.broadcast(packed)).withColumn("__n", near).withColumns({"cluster": F.col("__n.cluster"), "d2": F.col("__n.d2")}).drop("__c", "__n")


def kmeans_step(points: DataFrame, centres: DataFrame, key: str, vec: str) -> DataFrame:
    """Centres after one round, with cluster sizes and inertia; partial sums per task, one row per cluster and dimension shuffled."""
    a = assign(points, centres, key, vec)
    inertia = a.groupBy("cluster").agg(F.count("*").alias("n"), F.sum("d2").alias("inertia"))
    means = a.select("cluster", F.posexplode(vec).alias("i", "v")).groupBy("cluster", "i").agg(F.avg("v").alias("v"))
    centre = means.groupBy("cluster").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "v"))), lambda s: s["v"]).alias("centre"))
    return centre.join(inertia, "cluster")


def kmeans_spark(points: DataFrame, centres: DataFrame, key: str, vec: str, iters: int) -> DataFrame:
    """Some rounds over points of any number; each round's centres (k rows) are taken to the driver and cut the lineage."""
    spark = points.sparkSession
    for _ in range(iters):
        step = kmeans_step(points, centres, key, vec)
        centres = spark.createDataFrame([(r["cluster"], r["centre"], r["n"], r["inertia"]) for r in step.collect()], "cluster int, centre array<double>, n long, inertia double")
    return centres


#: Six points in two groups.
TINY = [(1, [1.0, 1.0]), (2, [1.5, 2.0]), (3, [2.0, 1.0]), (4, [8.0, 8.0]), (5, [9.0, 8.5]), (6, [8.5, 9.5])]
_T = "p(id, x, y) AS (VALUES " + ", ".join(f"({i}, {v[0]}::DOUBLE, {v[1]}::DOUBLE)" for i, v in TINY) + ")"


def _tiny(spark):
    return spark.createDataFrame(TINY, "id int, v array<double>"), spark.createDataFrame([(0, [1.0, 1.0]), (1, [2.0, 1.0])], "cluster int, centre array<double>")


_FIT = f"""WITH RECURSIVE {_T}, it AS (SELECT 0 AS k, 1.0::DOUBLE AS ax, 1.0::DOUBLE AS az, 2.0::DOUBLE AS bx, 1.0::DOUBLE AS bz
UNION ALL SELECT it.k + 1, (SELECT avg(x) FROM p WHERE (x-ax)*(x-ax)+(y-az)*(y-az) <= (x-bx)*(x-bx)+(y-bz)*(y-bz)), (SELECT avg(y) FROM p WHERE (x-ax)*(x-ax)+(y-az)*(y-az) <= (x-bx)*(x-bx)+(y-bz)*(y-bz)),
 (SELECT avg(x) FROM p WHERE (x-ax)*(x-ax)+(y-az)*(y-az) > (x-bx)*(x-bx)+(y-bz)*(y-bz)), (SELECT avg(y) FROM p WHERE (x-ax)*(x-ax)+(y-az)*(y-az) > (x-bx)*(x-bx)+(y-bz)*(y-bz)) FROM it WHERE it.k < 5)
SELECT CAST(unnest([0, 1]) AS INT) AS cluster, round(unnest([ax, bx]), 6) AS x, round(unnest([az, bz]), 6) AS y FROM it WHERE k = 5"""


def _k_rule(rule):
    def q(spark, d):
        from .factor import METRICS, metric_factors, trials

        _, load, _ = metric_factors(trials(spark, d), METRICS, "pc")
        return spark.createDataFrame([(rule, choose_k(load, 9, rule))], "rule string, k int")

    return q


def q_vectors(spark, d):
    """One round over all embeddings from five given centres."""
    v = table(spark, d, "embeddings").select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: x.cast("double")).alias("v"))
    centres = v.where("id < 5").select(F.col("id").cast("int").alias("cluster"), F.col("v").alias("centre"))
    return kmeans_step(v, centres, "id", "v").select("cluster", "n", F.round("inertia", 4).alias("inertia"))


QUERIES = {
    "kmeans_step": (
        q_vectors,
        """WITH c AS (SELECT vec_id AS cluster, embedding::DOUBLE[] AS centre FROM embeddings WHERE vec_id < 5), a AS (SELECT vec_id, cluster, list_sum(list_transform(list_zip(embedding::DOUBLE[], centre), lambda z: (z[1]-z[2])*(z[1]-z[2]))) AS d2 FROM embeddings, c),
        b AS (SELECT * FROM a QUALIFY row_number() OVER (PARTITION BY vec_id ORDER BY d2, cluster) = 1) SELECT CAST(cluster AS INT) AS cluster, count(*) AS n, round(sum(d2), 4) AS inertia FROM b GROUP BY 1""",
    ),
    "kmeans_fit": (lambda s, d: kmeans_spark(*_tiny(s), "id", "v", 5).select("cluster", F.round(F.element_at("centre", 1), 6).alias("x"), F.round(F.element_at("centre", 2), 6).alias("y")), _FIT),
    "distortion_k": (_k_rule("distortion"), None),
    "silhouette_k": (_k_rule("silhouette"), None),
    "elbow_k": (_k_rule("elbow"), None),
    "gap_k": (_k_rule("gap"), None),
}
