"""Pruning of redundant metrics: correlation, factor analysis, clusters of metrics, one kept per cluster."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import METRICS, TRIALS, WITH_TRIALS, trials
from .kmeans import choose_k, fit_kmeans
from .linalg import moments


def nonconstant(df: DataFrame, metrics: list[str]) -> list[str]:
    """Metrics that vary at all."""
    row = df.agg(*[F.stddev_pop(m).alias(m) for m in metrics], *[F.max(F.abs(m)).alias(f"__a_{m}") for m in metrics]).first()
    return [m for m in metrics if row[m] is not None and row[m] > 1e-9 * max(1.0, row[f"__a_{m}"])]


def factor_analysis(corr: np.ndarray, q: int, method: str = "em", iterations: int = 2000, tol: float = 1e-9) -> tuple[np.ndarray, np.ndarray]:
    """(loadings p x q, uniquenesses): common factors of unit variance, uncorrelated, in order of the variance they explain.

    ``em``: maximum likelihood by expectation maximisation on the correlations.
    ``paf``: principal axes, with communalities from iteration to iteration.
    ``pc``: principal components scaled to loadings. Signs are set so that each
    factor's largest loading is positive.
    """
    p = len(corr)
    values, vectors = np.linalg.eigh(corr)
    top = np.argsort(values)[::-1][:q]
    load = vectors[:, top] * np.sqrt(np.maximum(values[top], 0))
    unique = np.clip(1 - (load**2).sum(axis=1), 1e-6, 1)
    if method == "paf":
        for _ in range(iterations):
            reduced = corr - np.diag(unique)
            v, u = np.linalg.eigh(reduced)
            at = np.argsort(v)[::-1][:q]
            load = u[:, at] * np.sqrt(np.maximum(v[at], 0))
            new = np.clip(1 - (load**2).sum(axis=1), 1e-6, 1)
            done = np.abs(new - unique).max() < tol
            unique = new
            if done:
                break
    elif method == "em":
        for _ in range(iterations):
            inner = load.T / unique
            beta = np.linalg.solve(np.eye(q) + inner @ load, inner)
            second = np.eye(q) - beta @ load + beta @ corr @ beta.T
            load = corr @ beta.T @ np.linalg.inv(second)
            new = np.clip(np.diag(corr - load @ beta @ corr), 1e-6, 1)
            done = np.abs(new - unique).max() < tol
            unique = new
            if done:
                break
    elif method != "pc":
        raise ValueError(method)
    # rotate to the order of explained variance
    scaled = load / np.sqrt(unique)[:, None] if method == "em" else load
    _, rot = np.linalg.eigh(scaled.T @ scaled)
    load = load @ rot[:, ::-1]
    load = load[:, np.argsort(-(load**2).sum(axis=0), kind="stable")]
    big = np.abs(load).argmax(axis=0)
    return load * np.where(load[big, np.arange(q)] < 0, -1, 1), unique


def pick_factors(corr: np.ndarray, rule: str = "variance", share: float = 0.95, fixed: int = 2) -> int:
    """Number of factors: share of variance, eigenvalues above 1, or a fixed number."""
    values = np.sort(np.linalg.eigvalsh(corr))[::-1]
    if rule == "kaiser":
        return max(1, int((values > 1).sum()))
    if rule == "fixed":
        return min(fixed, len(corr))
    return int(np.searchsorted(np.cumsum(values) / values.sum(), share) + 1)


def metric_factors(df: DataFrame, metrics: list[str], method: str = "em", rule: str = "variance") -> tuple[list[str], np.ndarray, np.ndarray]:
    """Metrics that vary, their loadings and uniquenesses. Trials stay in Spark; what comes back is the metrics' correlation matrix."""
    live = nonconstant(df, metrics)
    corr = moments(df.select(*live), live).correlation()
    load, unique = factor_analysis(corr, pick_factors(corr, rule), method)
    return live, load, unique


def loadings_frame(spark: SparkSession, metrics: list[str], load: np.ndarray, unique: np.ndarray) -> DataFrame:
    return spark.createDataFrame([(m, [float(v) for v in row], float(u)) for m, row, u in zip(metrics, load, unique, strict=True)], "metric string, loading array<double>, uniqueness double")


def factor_variance(loadings: DataFrame) -> DataFrame:
    """(factor, variance, share): the variance that each factor explains."""
    total = loadings.agg(F.count("*").alias("p"))
    rows = loadings.select(F.posexplode("loading").alias("factor", "v")).groupBy("factor").agg(F.sum(F.col("v") * F.col("v")).alias("variance"))
    return rows.crossJoin(F.broadcast(total)).select("factor", "variance", (F.col("variance") / F.col("p")).alias("share"))


def representatives(points: DataFrame) -> DataFrame:
    """Of rows (cluster, metric, dist) the one nearest the centre; ties by name."""
    w = Window.partitionBy("cluster").orderBy("dist", "metric")
    return points.withColumn("nth", F.row_number().over(w)).where("nth = 1").drop("nth")


def discard_hinted(points: DataFrame, hints: DataFrame) -> DataFrame:
    """Metrics without the clusters that hold one named as useless by the user."""
    bad = points.join(hints, "metric", "left_semi").select("cluster").distinct()
    return points.join(bad, "cluster", "left_anti")


def reduction(points: DataFrame, kept: DataFrame) -> DataFrame:
    a, b = points.agg(F.count("*").alias("all_metrics")), kept.agg(F.count("*").alias("kept"))
    return a.crossJoin(F.broadcast(b)).withColumn("reduction", 1 - F.col("kept") / F.col("all_metrics"))


def prune_metrics(df: DataFrame, metrics: list[str], method: str = "em", rule: str = "distortion", kmax: int = 15, useless: list[str] = ()) -> DataFrame:
    """(metric, cluster, dist, kept) of every metric that varies; all metrics remain stored, only later work takes the kept ones."""
    spark = df.sparkSession
    live, load, _ = metric_factors(df, metrics, method)
    k = choose_k(load, min(kmax, max(2, len(live) // 2 + 1)), rule)
    centres, label, _ = fit_kmeans(load, k)
    rows = [(m, int(c), float(np.linalg.norm(x - centres[c]))) for m, c, x in zip(live, label, load, strict=True)]
    points = spark.createDataFrame(rows, "metric string, cluster int, dist double")
    if useless:
        points = discard_hinted(points, spark.createDataFrame([(m,) for m in useless], "metric string"))
    kept = representatives(points).select("metric", F.lit(True).alias("kept"))
    return points.join(kept, "metric", "left").withColumn("kept", F.coalesce("kept", F.lit(False)))


def _loadings(spark, d, method="em"):
    return loadings_frame(spark, *metric_factors(trials(spark, d), METRICS, method))


#: A clustering as literals, for what reads one.
POINTS = [("pages_read", 0, 0.02), ("bytes_read", 0, 0.02), ("read_wait", 0, 0.05), ("log_flush", 1, 0.03), ("log_wait", 1, 0.01), ("log_bytes", 1, 0.04), ("rows_sorted", 2, 0.01), ("cpu_ms", 2, 0.01), ("net_bytes", 3, 0.02), ("net_pkts", 3, 0.06), ("junk1", 4, 0.0)]
_P = "p(metric, cluster, dist) AS (VALUES " + ", ".join(map(str, POINTS)) + ")"
_REP = f"WITH {_P}, r AS (SELECT * FROM p QUALIFY row_number() OVER (PARTITION BY cluster ORDER BY dist, metric) = 1)"


def _points(spark):
    return spark.createDataFrame(POINTS, "metric string, cluster int, dist double")


#: Groups of metrics as planted, and the pairs within them.
_GROUPS = [("pages_read", "bytes_read", "read_wait"), ("log_flush", "log_wait", "log_bytes"), ("rows_sorted", "cpu_ms"), ("net_bytes", "net_pkts"), ("junk1",)]
_PAIRS = [(g, a, b) for g in _GROUPS for i, a in enumerate(g) for b in g[i + 1 :]]


def _measured(spark, d):
    """The metrics of all trials in their groups: distance is one less the mean correlation with the others of the group."""
    names = [m for g in _GROUPS for m in g]
    r = moments(trials(spark, d).select(*names), names).correlation()
    of = lambda m, g: round(1 - sum(abs(float(r[names.index(m), names.index(o)])) for o in g if o != m) / (len(g) - 1), 6) if len(g) > 1 else 0.0
    return spark.createDataFrame([(m, i, of(m, g)) for i, g in enumerate(_GROUPS) for m in g], "metric string, cluster int, dist double")


def _dist_sql(m: str, g: tuple[str, ...]) -> str:
    pairs = [f"abs({a}__{b})" for h, a, b in _PAIRS if h == g and m in (a, b)]
    return f"round(1 - ({' + '.join(pairs)}) / {len(pairs)}.0, 6)" if pairs else "0.0"


_MEASURED = f"""{TRIALS}, r AS (SELECT {", ".join(f"corr({a}, {b}) AS {a}__{b}" for _, a, b in _PAIRS)} FROM trials),
p AS ({" UNION ALL ".join(f"SELECT '{m}' AS metric, CAST({i} AS INT) AS cluster, CAST({_dist_sql(m, g)} AS DOUBLE) AS dist FROM r" for i, g in enumerate(_GROUPS) for m in g)})"""


def q_corr(spark, d):
    t = trials(spark, d)
    live = [m for m in METRICS if m != "const_m"]
    r = moments(t.select(*live), live).correlation()
    return spark.createDataFrame([(a, b, round(float(r[i, j]), 5)) for i, a in enumerate(live) for j, b in enumerate(live) if i < j], "a string, b string, r double")


def documents_metrics(spark, d):
    from ..fixtures import table

    docs = table(spark, d, "documents")
    text = F.coalesce(F.col("text"), F.lit(""))
    words = F.filter(F.split(F.regexp_replace(text, r"[\n\t]", " "), " "), lambda w: w != "")
    return docs.select(
        F.col("n_chars").cast("double").alias("n_chars"), F.octet_length(text).cast("double").alias("bytes"), F.size(words).cast("double").alias("words"),
        F.size(F.array_distinct(words)).cast("double").alias("distinct_words"), (F.size(F.split(text, "\n")) * 1.0).alias("lines"), F.length(F.regexp_replace(text, "[^0-9]", "")).cast("double").alias("digits"),
    )


def q_documents_corr(spark, d):
    cols = ["n_chars", "bytes", "words", "distinct_words", "lines", "digits"]
    r = moments(documents_metrics(spark, d), cols).correlation()
    return spark.createDataFrame([(cols[j], round(float(r[0, j]), 5)) for j in range(1, 6)], "metric string, r double")


_LIVE = [m for m in METRICS if m != "const_m"]
QUERIES = {
    "nonconstant_metrics": (
        lambda s, d: s.createDataFrame([(m,) for m in nonconstant(trials(s, d), METRICS)], "metric string"),
        f"{WITH_TRIALS}, v AS (SELECT unnest([{', '.join(repr(m) for m in METRICS)}]) AS metric, unnest([{', '.join(f'stddev_pop({m})' for m in METRICS)}]) AS sd FROM trials) SELECT metric FROM v WHERE sd > 1e-6",
    ),
    "metric_corr": (q_corr, WITH_TRIALS + " " + " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, round(corr({a}, {b}), 5) AS r FROM trials" for i, a in enumerate(_LIVE) for b in _LIVE[i + 1 :])),
    "documents_metric_corr": (
        q_documents_corr,
        """WITH w AS (SELECT n_chars, strlen(text) AS bytes, list_filter(string_split_regex(text, '[ \\n\\t]'), lambda x: x <> '') AS words, len(text) - len(replace(text, chr(10), '')) + 1 AS lines, len(regexp_replace(text, '[^0-9]', '', 'g')) AS digits FROM documents)
        SELECT unnest(['bytes', 'words', 'distinct_words', 'lines', 'digits']) AS metric, round(unnest([corr(n_chars, bytes), corr(n_chars, len(words)), corr(n_chars, len(list_distinct(words))), corr(n_chars, lines), corr(n_chars, digits)]), 5) AS r FROM w""",
    ),
    "factor_loadings": (lambda s, d: _loadings(s, d).select("metric", F.transform("loading", lambda v: F.round(v, 4)).alias("loading"), F.round("uniqueness", 4).alias("uniqueness")), None),
    "factor_loadings_axis": (lambda s, d: _loadings(s, d, "paf").select("metric", F.transform("loading", lambda v: F.round(v, 4)).alias("loading")), None),
    "factor_loadings_components": (lambda s, d: _loadings(s, d, "pc").select("metric", F.transform("loading", lambda v: F.round(v, 4)).alias("loading")), None),
    "factor_variance": (lambda s, d: factor_variance(_loadings(s, d)).select("factor", F.round("variance", 4).alias("variance"), F.round("share", 4).alias("share")), None),
    "factor_map": (lambda s, d: _loadings(s, d).select("metric", F.round(F.element_at("loading", 1), 4).alias("f1"), F.round(F.element_at("loading", 2), 4).alias("f2")), None),
    "prune_metrics": (lambda s, d: prune_metrics(trials(s, d), METRICS).select("metric", "cluster", F.round("dist", 4).alias("dist"), "kept"), None),
    "cluster_representatives": (
        lambda s, d: representatives(_measured(s, d)),
        f"WITH {_MEASURED} SELECT metric, cluster, dist FROM p QUALIFY row_number() OVER (PARTITION BY cluster ORDER BY dist, metric) = 1",
    ),
    "metric_reduction": (lambda s, d: reduction(_points(s), representatives(_points(s))).withColumn("reduction", F.round("reduction", 6)), f"{_REP} SELECT (SELECT count(*) FROM p) AS all_metrics, count(*) AS kept, round(1 - count(*)::DOUBLE / (SELECT count(*) FROM p), 6) AS reduction FROM r"),
    "discard_useless": (
        lambda s, d: discard_hinted(_measured(s, d), s.createDataFrame([("net_pkts",), ("junk1",)], "metric string")).select("metric", "cluster", "dist"),
        f"WITH {_MEASURED} SELECT metric, cluster, dist FROM p WHERE cluster NOT IN (SELECT cluster FROM p WHERE metric IN ('net_pkts', 'junk1'))",
    ),
}
