"""The Lasso from sufficient statistics: single penalty, path, exact path, and what a path says about knobs."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import NUMERIC_KNOBS, WITH_TRIALS, trials
from .encode import poly2_matrix, poly2_names
from .linalg import Moments, moments, ols, ridge


def lasso(xx: np.ndarray, xy: np.ndarray, penalty: float, start: np.ndarray | None = None, tol: float = 1e-9, sweeps: int = 2000) -> np.ndarray:
    """Weights that minimise half the mean squared error plus penalty times the sum of absolute weights.

    Coordinate descent on moments of standardized columns, cycling over the active
    ones and checking all others after each time they have settled.
    """
    w = np.zeros(len(xy)) if start is None else start.copy()
    grad = xy - xx @ w
    diag = np.diag(xx)

    def sweep(at: np.ndarray) -> float:
        nonlocal grad
        moved = 0.0
        for j in at:
            if diag[j] <= 1e-12:
                continue
            rho = grad[j] + diag[j] * w[j]
            new = np.sign(rho) * max(abs(rho) - penalty, 0.0) / diag[j]
            if new != w[j]:
                grad -= xx[:, j] * (new - w[j])
                moved = max(moved, abs(new - w[j]))
                w[j] = new
        return moved

    every = np.arange(len(xy))
    for _ in range(sweeps):
        if sweep(every) < tol:
            break
        for _ in range(sweeps):
            if sweep(np.flatnonzero(w)) < tol:
                break
    return w


def lambda_max(xy: np.ndarray) -> float:
    """The least penalty at which every weight is zero."""
    return float(np.abs(xy).max(initial=0.0))


def lasso_path(xx: np.ndarray, xy: np.ndarray, steps: int = 100, ratio: float = 1e-3) -> tuple[np.ndarray, np.ndarray]:
    """Penalties from all-zero downwards in equal steps of the logarithm, and the weights at each; every fit starts from the one before."""
    top = lambda_max(xy)
    penalties = top * ratio ** (np.arange(steps) / max(1, steps - 1)) if top > 0 else np.zeros(steps)
    out = np.zeros((steps, len(xy)))
    w = np.zeros(len(xy))
    for k, lam in enumerate(penalties):
        w = lasso(xx, xy, lam, w) if lam > 0 else w
        out[k] = w
    return penalties, out


def lars_path(xx: np.ndarray, xy: np.ndarray, most: int | None = None) -> list[tuple[float, int, np.ndarray]]:
    """(penalty, feature that enters or leaves, weights) at each knot of the exact path, by least-angle steps."""
    p = len(xy)
    w = np.zeros(p)
    corr = xy.copy()
    active: list[int] = []
    knots: list[tuple[float, int, np.ndarray]] = []
    dropped = -1
    for _ in range(most or 8 * p):
        c = np.abs(corr).max()
        if c < 1e-10:
            break
        if dropped < 0:
            rest = [j for j in range(p) if j not in active and np.abs(corr[j]) > c - 1e-9]
            if not rest and len(active) == p:
                break
            if rest:
                active.append(rest[0])
                knots.append((float(c), rest[0], w.copy()))
        signs = np.sign(corr[active])
        g = np.linalg.pinv(xx[np.ix_(active, active)]) @ signs
        move = xx[:, active] @ g
        step = c
        for j in range(p):
            if j in active or j == dropped:
                continue
            for a, b in ((c - corr[j], 1 - move[j]), (c + corr[j], 1 + move[j])):
                if b > 1e-12 and 1e-12 < a / b < step:
                    step = a / b
        dropped = -1
        for k, j in enumerate(active):
            if abs(g[k]) > 1e-15 and 1e-12 < -w[j] / g[k] < step:
                step, dropped = -w[j] / g[k], j
        w[active] += step * g
        corr = xy - xx @ w
        if dropped >= 0:
            w[dropped] = 0.0
            active.remove(dropped)
            knots.append((float(np.abs(corr).max()), dropped, w.copy()))
    return knots


def path_frame(spark: SparkSession, penalties: np.ndarray, weights: np.ndarray, names: list[str], target: str = "latency") -> DataFrame:
    """(target, step, penalty, feature, weight): the nonzero part of a path."""
    rows = [(target, k, float(penalties[k]), names[j], float(weights[k, j])) for k in range(len(penalties)) for j in np.flatnonzero(np.abs(weights[k]) > 1e-10)]
    return spark.createDataFrame(rows, "target string, step int, penalty double, feature string, weight double")


def entries(path: DataFrame) -> DataFrame:
    """(target, feature, step, weight): where each feature enters, with its weight there."""
    return path.groupBy("target", "feature").agg(F.min(F.struct("step", "weight")).alias("e")).select("target", "feature", "e.step", "e.weight")


def parts_of(feature: Column) -> Column:
    """Knobs of a feature: of a product two, of a dummy or square one."""
    return F.transform(F.split(feature, r"\*"), lambda x: F.regexp_replace(x, r"(\^2|=.*)$", ""))


def rank_knobs(path: DataFrame) -> DataFrame:
    """(target, knob, step, weight, position): knobs by the first entry of any of their features; ties by the larger weight, then by name."""
    e = entries(path).withColumn("knob", F.explode(F.array_distinct(parts_of(F.col("feature")))))
    first = e.groupBy("target", "knob").agg(F.min(F.struct(F.col("step"), (-F.abs("weight")).alias("size"), F.col("feature"), F.col("weight"))).alias("f"))
    w = Window.partitionBy("target").orderBy("f.step", "f.size", "knob")
    return first.select("target", "knob", "f.step", "f.weight", F.row_number().over(w).alias("position"))


def knob_dependencies(path: DataFrame) -> DataFrame:
    """(target, a, b, step): pairs of knobs whose product is selected."""
    e = entries(path).where(F.col("feature").contains("*")).withColumn("p", F.array_sort(parts_of(F.col("feature"))))
    return e.where(F.element_at("p", 1) != F.element_at("p", 2)).groupBy("target", F.element_at("p", 1).alias("a"), F.element_at("p", 2).alias("b")).agg(F.min("step").alias("step"))


def knob_shape(path: DataFrame, near: int = 10) -> DataFrame:
    """(target, knob, linear, square, shape): nonlinear where the square enters first or within ``near`` steps of the linear term."""
    e = entries(path).where(~F.col("feature").contains("*") & ~F.col("feature").contains("="))
    e = e.withColumns({"knob": F.regexp_replace("feature", r"\^2$", ""), "sq": F.col("feature").endswith("^2")})
    out = e.groupBy("target", "knob").agg(F.min(F.when(~F.col("sq"), F.col("step"))).alias("linear"), F.min(F.when(F.col("sq"), F.col("step"))).alias("square"))
    far = F.col("square").isNull() | (F.col("square") - F.col("linear") > near)
    return out.withColumn("shape", F.when(F.col("linear").isNotNull() & far, F.lit("near linear")).otherwise(F.lit("nonlinear")))


def path_topk(path: DataFrame, k: int = 8) -> DataFrame:
    """The k features that enter first."""
    w = Window.partitionBy("target").orderBy("step", F.desc(F.abs("weight")), "feature")
    return entries(path).withColumn("position", F.row_number().over(w)).where(F.col("position") <= k)


#: Dummy columns of the trials; all levels, none left out.
DUMMIES = [f"flush={v}" for v in range(1, 6)]


def design(df: DataFrame, targets: list[str], dummies: bool = True) -> Moments:
    """Moments of the standardized second-degree design with its targets: two passes, nothing written out."""
    base = [*NUMERIC_KNOBS, *(DUMMIES if dummies else [])]
    rows = df.select(*NUMERIC_KNOBS, *[(F.col("flush") == int(n[-1])).cast("double").alias(n) for n in DUMMIES], *targets)
    first = moments(rows, base)
    mean, sd = first.mean, np.where(first.sd() > 0, first.sd(), 1)
    k = len(base)
    expand = lambda x: np.column_stack([poly2_matrix((x[:, :k] - mean) / sd, base), x[:, k:]])
    return moments(rows, [*base, *targets], expand, [*poly2_names(base), *targets])


def rank_knobs_multi(df: DataFrame, targets: list[str], steps: int = 100) -> DataFrame:
    """Paths of several targets over one cross-product matrix, in one table."""
    m = design(df, targets)
    xx, xy, names = m.regression(targets)
    out = None
    for k, t in enumerate(targets):
        frame = path_frame(df.sparkSession, *lasso_path(xx, xy[:, k], steps), names, t)
        out = frame if out is None else out.unionByName(frame)
    return out


def q_path(spark, d):
    return rank_knobs_multi(trials(spark, d), ["latency"])


def _simple(spark, d, y="charge"):
    m = moments(trials(spark, d).select("price", "discount", "rate", y), ["price", "discount", "rate", y])
    xx, xy, names = m.regression([y])
    return m, xx, xy[:, 0], names


def q_ols(spark, d):
    m, xx, xy, names = _simple(spark, d)
    w, t = ols(xx, xy, m.n)
    return spark.createDataFrame([(n, round(float(v), 6)) for n, v in zip(names, w, strict=True)], "feature string, weight double")


def q_ridge(spark, d):
    _, xx, xy, names = _simple(spark, d)
    return spark.createDataFrame([(n, round(float(v), 6)) for n, v in zip(names, ridge(xx, xy, 0.5), strict=True)], "feature string, weight double")


def q_lasso(spark, d):
    _, xx, xy, names = _simple(spark, d)
    w = lasso(xx, xy, 0.05)
    return spark.createDataFrame([(n, round(float(v), 6)) for n, v in zip(names, w, strict=True)], "feature string, weight double")


def q_lambda_max(spark, d):
    t = trials(spark, d)
    return t.agg(F.round(F.greatest(*[F.abs(F.corr(c, "latency")) for c in NUMERIC_KNOBS]), 6).alias("lambda_max"))


#: Three standardized features of the charge: their correlations, as inputs of closed forms in SQL.
_R = f"""{WITH_TRIALS}, r AS (SELECT corr(price, discount) AS ab, corr(price, rate) AS ac, corr(discount, rate) AS bc, corr(price, charge) AS ay, corr(discount, charge) AS byy, corr(rate, charge) AS cy FROM trials)"""


def _solve3(add: str) -> str:
    """SQL for the solution of the three normal equations with ``add`` on the diagonal, by determinants."""
    d = f"(1 + {add})"
    det = lambda m: f"({m[0]}*({m[4]}*{m[8]}-{m[5]}*{m[7]})-{m[1]}*({m[3]}*{m[8]}-{m[5]}*{m[6]})+{m[2]}*({m[3]}*{m[7]}-{m[4]}*{m[6]}))"
    base = [d, "ab", "ac", "ab", d, "bc", "ac", "bc", d]
    out = []
    for k, name in enumerate(("price", "discount", "rate")):
        m = list(base)
        for row, y in enumerate(("ay", "byy", "cy")):
            m[3 * row + k] = y
        out.append(f"SELECT '{name}' AS feature, round({det(m)} / {det(base)}, 6) AS weight FROM r")
    return _R + " " + " UNION ALL ".join(out)


_SOFT = "sign({r}) * greatest(abs({r}) - 0.05, 0)"
_A1 = _SOFT.format(r="(ay - ab * b - ac * c)")
_LASSO = _R.replace("WITH", "WITH RECURSIVE", 1) + f""", it AS (SELECT 0 AS k, 0.0::DOUBLE AS a, 0.0::DOUBLE AS b, 0.0::DOUBLE AS c
  UNION ALL SELECT k, a, b, {_SOFT.format(r="(cy - ac * a - bc * b)")} FROM (SELECT k, a, {_SOFT.format(r="(byy - ab * a - bc * c)")} AS b, c, ac, bc, cy FROM (
    SELECT k + 1 AS k, {_A1} AS a, b, c, ab, ac, bc, byy, cy FROM it, r WHERE k < 60)))
SELECT unnest(['price', 'discount', 'rate']) AS feature, round(unnest([a, b, c]), 6) AS weight FROM it WHERE k = 60"""

#: A path as literals, so that what reads a path can be checked in SQL.
PATH_ROWS = [
    ("latency", 0, "mem^2", -0.1), ("latency", 1, "mem^2", -0.2), ("latency", 2, "mem", 0.05), ("latency", 3, "mem*log", -0.2), ("latency", 3, "log^2", 0.1), ("latency", 7, "disc", 0.02), ("latency", 9, "flush=1", -0.03),
    ("latency", 9, "flush=5", 0.04), ("latency", 12, "disc*flush=1", 0.01), ("latency", 30, "disc^2", 0.01), ("latency", 14, "log", -0.01), ("charge", 0, "price", 0.9), ("charge", 4, "disc", -0.1), ("charge", 5, "price*disc", -0.05), ("charge", 6, "tax", 0.03),
]
_PATH = "p(target, step, feature, weight) AS (VALUES " + ", ".join(f"('{t}', {s}, '{f}', {w})" for t, s, f, w in PATH_ROWS) + "), e AS (SELECT target, feature, min(step) AS step, arg_min(weight, step) AS weight FROM p GROUP BY 1, 2)"
_KNOBS = "k AS (SELECT DISTINCT target, feature, step, weight, regexp_replace(unnest(string_split(feature, '*')), '(\\^2|=.*)$', '') AS knob FROM e)"
_RANK = f"WITH {_PATH}, {_KNOBS}, f AS (SELECT target, knob, step, weight, row_number() OVER (PARTITION BY target, knob ORDER BY step, -abs(weight), feature) AS nth FROM k), r AS (SELECT target, knob, step, weight, row_number() OVER (PARTITION BY target ORDER BY step, -abs(weight), knob) AS position FROM f WHERE nth = 1)"


def _stored(spark):
    return spark.createDataFrame([(t, s, 1.0, f, w) for t, s, f, w in PATH_ROWS], "target string, step int, penalty double, feature string, weight double")


def _cast(*cols: str) -> str:
    return ", ".join(f"CAST({c} AS INT) AS {c}" if c in ("step", "position", "linear", "square") else f"CAST({c} AS DOUBLE) AS {c}" if c == "weight" else c for c in cols)


QUERIES = {
    "ols_single": (
        lambda s, d: trials(s, d).groupBy("dbms", "version").agg(F.round(F.regr_slope("latency", "mem"), 6).alias("slope"), F.round(F.regr_r2("latency", "mem"), 6).alias("r2")),
        f"{WITH_TRIALS} SELECT dbms, version, round(regr_slope(latency, mem), 6) AS slope, round(regr_r2(latency, mem), 6) AS r2 FROM trials GROUP BY 1, 2",
    ),
    "ols_fit": (q_ols, _solve3("0")),
    "ridge_fit": (q_ridge, _solve3("0.5")),
    "lasso_fit": (q_lasso, _LASSO),
    "lasso_lambda_max": (q_lambda_max, f"{WITH_TRIALS} SELECT round(greatest({', '.join(f'abs(corr({c}, latency))' for c in NUMERIC_KNOBS)}), 6) AS lambda_max FROM trials"),
    "lasso_path": (lambda s, d: q_path(s, d).select("target", "step", F.round("penalty", 6).alias("penalty"), "feature", F.round("weight", 5).alias("weight")), None),
    "lasso_path_multi": (lambda s, d: rank_knobs(rank_knobs_multi(trials(s, d), ["latency", "pages_read", "log_flush", "rows_sorted", "net_bytes"])).select("target", "knob", "step", "position"), None),
    "lasso_path_top8": (lambda s, d: path_topk(q_path(s, d)).select("target", "feature", "step", F.round("weight", 5).alias("weight"), "position"), None),
    "knob_rank_trials": (lambda s, d: rank_knobs(q_path(s, d)).select("target", "knob", "step", "position"), None),
    "first_feature": (lambda s, d: path_topk(_stored(s), 1).select("target", "feature", "step", "weight"), f"WITH {_PATH} SELECT {_cast('target', 'feature', 'step', 'weight')} FROM e QUALIFY row_number() OVER (PARTITION BY target ORDER BY step, -abs(weight), feature) = 1"),
    "knob_rank": (lambda s, d: rank_knobs(_stored(s)), f"{_RANK} SELECT {_cast('target', 'knob', 'step', 'weight', 'position')} FROM r"),
    "topk_knobs": (lambda s, d: rank_knobs(_stored(s)).where("position <= 4").select("target", "knob", "position"), f"{_RANK} SELECT {_cast('target', 'knob', 'position')} FROM r WHERE position <= 4"),
    "knob_dependencies": (
        lambda s, d: knob_dependencies(_stored(s)),
        f"WITH {_PATH}, x AS (SELECT target, step, list_sort([regexp_replace(q, '(\\^2|=.*)$', '') FOR q IN string_split(feature, '*')]) AS q FROM e WHERE feature LIKE '%*%') SELECT target, q[1] AS a, q[2] AS b, CAST(min(step) AS INT) AS step FROM x WHERE q[1] <> q[2] GROUP BY 1, 2, 3",
    ),
    "knob_shape": (
        lambda s, d: knob_shape(_stored(s)),
        f"WITH {_PATH}, x AS (SELECT target, regexp_replace(feature, '\\^2$', '') AS knob, min(CASE WHEN feature NOT LIKE '%^2' THEN step END) AS linear, min(CASE WHEN feature LIKE '%^2' THEN step END) AS square FROM e WHERE feature NOT LIKE '%*%' AND feature NOT LIKE '%=%' GROUP BY 1, 2) SELECT {_cast('target', 'knob', 'linear', 'square')}, CASE WHEN linear IS NOT NULL AND (square IS NULL OR square - linear > 10) THEN 'near linear' ELSE 'nonlinear' END AS shape FROM x",
    ),
}
