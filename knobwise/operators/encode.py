"""Encoding of knobs: dummy columns, standard form, decile form, second degree."""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations
from operator import or_

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import WITH_TRIALS, trials
from ..sources.configs import staged


def levels(df: DataFrame, col: str) -> list[str]:
    """Levels of a categorical knob in order; a catalogue-sized list."""
    return sorted(str(r[0]) for r in df.select(col).where(F.col(col).isNotNull()).distinct().collect())


def dummy_columns(col: str, values: list[str]) -> list[Column]:
    """One 0/1 column per level, none left out; null and unknown levels are 0 in all of them."""
    return [F.coalesce((F.col(col).cast("string") == v).cast("double"), F.lit(0.0)).alias(f"{col}={v}") for v in values]


def dummy_encode(df: DataFrame, cols: dict[str, list[str]]) -> DataFrame:
    rest = [c for c in df.columns if c not in cols]
    return df.select(*rest, *[x for c, v in cols.items() for x in dummy_columns(c, v)])


def moments(df: DataFrame, cols: list[str]) -> DataFrame:
    """One row of mean and deviation of each column."""
    return df.agg(*[F.avg(c).alias(f"__m_{c}") for c in cols], *[F.stddev_pop(c).alias(f"__s_{c}") for c in cols])


def standardize(df: DataFrame, cols: list[str]) -> DataFrame:
    """Mean 0 and deviation 1; a constant column becomes 0. The moments are one row, joined by broadcast."""
    m = F.broadcast(moments(df, cols))  # one row
    z = {c: F.when(F.col(f"__s_{c}") > 0, (F.col(c) - F.col(f"__m_{c}")) / F.col(f"__s_{c}")).otherwise(F.col(c) * 0.0) for c in cols}
    return df.crossJoin(m).withColumns(z).select(*df.columns)


def decile_edges(df: DataFrame, keys: list[str], value: str, exact: bool = True) -> DataFrame:
    """(keys, edges): the nine inner deciles of a value; by mergeable sketches instead for groups of any size."""
    at = [k / 10 for k in range(1, 10)]
    how = F.percentile(value, F.array(*[F.lit(q) for q in at])) if exact else F.percentile_approx(value, at, 10_000)
    return df.groupBy(*keys).agg(how.alias("edges"))


def bin_of(value: Column, edges: Column) -> Column:
    """1 + the number of edges below the value: 1 to 10."""
    return F.when(value.isNotNull(), F.size(F.filter(edges, lambda e: e < value)) + 1).cast("int")


def exact_quantiles(df: DataFrame, cols: list[str], at: list[float], accuracy: int = 10_000) -> dict[str, list[float] | None]:
    """Interpolated quantiles of whole columns, None for a column without values; no task keeps a column's distinct values.

    A sketch brackets each quantile by twice its rank error; the rows below a bracket are
    counted, and only those inside are ranked. A bracket that misses its ranks is replaced
    by the whole column. The driver gets a few numbers per column and quantile.
    """
    ends = [min(1.0, max(0.0, q + e / accuracy)) for q in at for e in (-2, 2)]
    names = range(len(cols))
    row = df.agg(*[F.percentile_approx(c, ends, accuracy).alias(f"e{i}") for i, c in enumerate(cols)], *[F.count(c).alias(f"n{i}") for i, c in enumerate(cols)]).first()
    live = [i for i in names if row[f"n{i}"]]
    out: dict[str, list[float] | None] = {c: None for c in cols}
    if not live:
        return out
    bracket = {(i, k): (float(row[f"e{i}"][2 * k]), float(row[f"e{i}"][2 * k + 1])) for i in live for k in range(len(at))}
    below = df.agg(*[F.count(F.when(cond, 1)).alias(f"{name}{i}_{k}") for (i, k), (lo, hi) in bracket.items() for name, cond in (("l", F.col(cols[i]) < lo), ("u", F.col(cols[i]) <= hi))]).first()
    ranks, before = {}, {}
    for i, k in bracket:
        position = (row[f"n{i}"] - 1) * at[k]
        ranks[i, k] = position, math.floor(position), math.ceil(position)
        before[i, k] = below[f"l{i}_{k}"]
        if not (before[i, k] <= ranks[i, k][1] and ranks[i, k][2] < below[f"u{i}_{k}"]):
            bracket[i, k], before[i, k] = None, 0
    inside = lambda i, k: F.col(cols[i]).isNotNull() if bracket[i, k] is None else F.col(cols[i]).between(*bracket[i, k])
    each = F.filter(F.array(*[F.when(inside(i, k), F.struct(F.lit(i).alias("i"), F.lit(k).alias("k"), F.col(cols[i]).cast("double").alias("v"))) for i, k in bracket]), lambda s: s.isNotNull())
    seen = df.where(reduce(or_, [inside(i, k) for i, k in bracket])).select(F.explode(each).alias("s")).groupBy("s.i", "s.k", "s.v").agg(F.count("*").alias("n"))
    plan = df.sparkSession.createDataFrame([(i, k, before[i, k], r[1], r[2]) for (i, k), r in ranks.items()], "i int, k int, before long, low long, high long")
    w = Window.partitionBy("i", "k").orderBy("v").rowsBetween(Window.unboundedPreceding, 0)
    end = seen.withColumn("end", F.sum("n").over(w)).join(F.broadcast(plan), ["i", "k"]).withColumn("end", F.col("end") + F.col("before"))  # a row per column and quantile
    holds = lambda r: (F.col("end") > F.col(r)) & (F.col("end") - F.col("n") <= F.col(r))
    found = {(r["i"], r["k"]): (r["a"], r["b"]) for r in end.groupBy("i", "k").agg(F.max(F.when(holds("low"), F.col("v"))).alias("a"), F.max(F.when(holds("high"), F.col("v"))).alias("b")).collect()}
    for i in live:
        out[cols[i]] = [a if a == b else (ranks[i, k][2] - ranks[i, k][0]) * a + (ranks[i, k][0] - ranks[i, k][1]) * b for k in range(len(at)) for a, b in [found[i, k]]]
    return out


def decile_scale(df: DataFrame, cols: list[str], exact: bool = True) -> DataFrame:
    """Columns replaced by their decile bins; the exact way writes the rows once and reads them four times."""
    at = [k / 10 for k in range(1, 10)]
    if exact:
        df = staged(df)
        edges = exact_quantiles(df, cols, at)
        return df.withColumns({c: bin_of(F.col(c), F.array(*map(F.lit, e)) if e else F.lit(None).cast("array<double>")) for c, e in edges.items()})
    edges = df.agg(*[F.percentile_approx(c, at, 10_000).alias(f"__e_{c}") for c in cols])
    return df.crossJoin(F.broadcast(edges)).withColumns({c: bin_of(F.col(c), F.col(f"__e_{c}")) for c in cols}).select(*df.columns)


def poly2_names(names: list[str], squares: bool = True, interactions: bool = True) -> list[str]:
    """Names of the features of degree two at most; squares of dummies and products of dummies of one knob are left out as degenerate."""
    knob = lambda n: n.partition("=")[0]
    out = list(names)
    if squares:
        out += [f"{n}^2" for n in names if "=" not in n]
    if interactions:
        out += [f"{a}*{b}" for a, b in combinations(names, 2) if "=" not in a or "=" not in b or knob(a) != knob(b)]
    return out


def poly2(df: DataFrame, cols: list[str], squares: bool = True, interactions: bool = True) -> DataFrame:
    """Second-degree features as generated projections of one stage."""
    rest = [c for c in df.columns if c not in cols]
    out = []
    for n in poly2_names(cols, squares, interactions):
        a, _, b = n.partition("*")
        col = F.col(f"`{a}`") * F.col(f"`{b}`") if b else F.col(f"`{n[:-2]}`") * F.col(f"`{n[:-2]}`") if n.endswith("^2") else F.col(f"`{n}`")
        out.append(col.alias(n))
    return df.select(*rest, *out)


def poly2_matrix(x: np.ndarray, names: list[str], squares: bool = True, interactions: bool = True) -> np.ndarray:
    """The same features of a block of rows."""
    at = {n: i for i, n in enumerate(names)}
    cols = []
    for n in poly2_names(names, squares, interactions):
        a, _, b = n.partition("*")
        cols.append(x[:, at[a]] * x[:, at[b]] if b else x[:, at[n[:-2]]] ** 2 if n.endswith("^2") else x[:, at[n]])
    return np.column_stack(cols)


def decode(row: dict[str, float], cols: dict[str, list[str]]) -> dict[str, str]:
    """Dummy values back to levels: the greatest of a knob's columns wins, the first of equals."""
    return {c: max(vs, key=lambda v: (row[f"{c}={v}"], -vs.index(v))) for c, vs in cols.items()}


def _std_sql(cols: list[str], source: str = "trials") -> str:
    return ", ".join(f"({c} - avg({c}) OVER ()) / stddev_pop({c}) OVER () AS {c}" for c in cols)


def q_dummy(spark, d):
    t = trials(spark, d).select("trial_key", F.col("flush").cast("string").alias("flush"), "durable")
    out = dummy_encode(t, {"flush": list("12345"), "durable": list("FOP")})
    return out.groupBy().agg(*[F.sum(f"`{c}`").cast("long").alias(c.replace("=", "_")) for c in out.columns if "=" in c], F.count("*").alias("n"))


def q_standardize(spark, d):
    t = standardize(trials(spark, d).select("workload", "mem", "log", "disc", "tax", "latency"), ["mem", "log", "disc", "tax", "latency"])
    return t.groupBy("workload").agg(F.count("*").alias("n"), *[F.round(F.avg(c), 6).alias(c) for c in ("mem", "log", "disc", "tax", "latency")], F.round(F.sum(F.col("latency") * F.col("mem")), 3).alias("lm"))


def q_deciles(spark, d):
    t = decile_scale(trials(spark, d).select("price", "latency", "pages_read"), ["price", "latency", "pages_read"])
    return t.groupBy("price", "latency").agg(F.count("*").alias("n"), F.sum("pages_read").alias("bins"))


def q_poly(spark, d):
    t = trials(spark, d)
    out = poly2(t.select("workload", "mem", "log", "disc"), ["mem", "log", "disc"])
    return out.groupBy("workload").agg(*[F.round(F.sum(f"`{c}`"), 4).alias(c.replace("*", "_x_").replace("^2", "_sq")) for c in out.columns[1:]])


QUERIES = {
    "dummy_encode": (
        q_dummy,
        f"{WITH_TRIALS} SELECT {', '.join(f'count(*) FILTER (flush = {v}) AS flush_{v}' for v in range(1, 6))}, {', '.join(f'''count(*) FILTER (durable = '{v}') AS durable_{v}''' for v in 'FOP')}, count(*) AS n FROM trials",
    ),
    "standardize": (
        q_standardize,
        f"{WITH_TRIALS}, z AS (SELECT workload, {_std_sql(['mem', 'log', 'disc', 'tax', 'latency'])} FROM trials) SELECT workload, count(*) AS n, round(avg(mem), 6) AS mem, round(avg(log), 6) AS log, round(avg(disc), 6) AS disc, round(avg(tax), 6) AS tax, round(avg(latency), 6) AS latency, round(sum(latency * mem), 3) AS lm FROM z GROUP BY 1",
    ),
    "decile_scale": (
        q_deciles,
        f"""{WITH_TRIALS}, e AS (SELECT {', '.join(f'quantile_cont({c}, [0.1,0.2,0.3,0.4,0.5,0.6,0.7,0.8,0.9]) AS e_{c}' for c in ('price', 'latency', 'pages_read'))} FROM trials),
        z AS (SELECT {', '.join(f'len(list_filter(e_{c}, lambda x: x < {c})) + 1 AS {c}' for c in ('price', 'latency', 'pages_read'))} FROM trials, e)
        SELECT CAST(price AS INT) AS price, CAST(latency AS INT) AS latency, count(*) AS n, CAST(sum(pages_read) AS BIGINT) AS bins FROM z GROUP BY 1, 2""",
    ),
    "poly2_features": (
        q_poly,
        f"{WITH_TRIALS} SELECT workload, round(sum(mem), 4) AS mem, round(sum(log), 4) AS log, round(sum(disc), 4) AS disc, round(sum(mem*mem), 4) AS mem_sq, round(sum(log*log), 4) AS log_sq, round(sum(disc*disc), 4) AS disc_sq, round(sum(mem*log), 4) AS mem_x_log, round(sum(mem*disc), 4) AS mem_x_disc, round(sum(log*disc), 4) AS log_x_disc FROM trials GROUP BY 1",
    ),
}
