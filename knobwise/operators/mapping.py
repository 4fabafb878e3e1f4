"""Workload mapping: which past workload does a target behave like?

Cells are medians per metric, workload and configuration; values become decile bins
with edges from the repository; the score of a workload is the mean over metrics of
the distance over the configurations that the target has tried.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import KEPT, METRICS, TRIALS, long_metrics, long_sql, trials
from .encode import bin_of, decile_edges

#: What has to agree for trials to be comparable.
SYSTEM = ["dbms", "version", "hardware"]


def workload_matrix(long: DataFrame, exact: bool = True) -> DataFrame:
    """(metric, workload, config, med): the median of repeats of a cell."""
    how = F.percentile("value", 0.5) if exact else F.percentile_approx("value", 0.5, 10_000)
    return long.groupBy("metric", "workload", "config").agg(how.alias("med"), F.count("*").alias("repeats"))


def decile_bins(cells: DataFrame, edges: DataFrame, value: str = "med", keys: list[str] | None = None) -> DataFrame:
    """Cells with their bins by the edges of their metric (and system, by ``keys``); nine numbers per metric are broadcast, those of many systems if the optimizer finds them small."""
    side = edges if keys else F.broadcast(edges)
    return cells.join(side, [*(keys or []), "metric"]).withColumn("bin", bin_of(F.col(value), F.col("edges"))).drop("edges")


def halved_cells(df: DataFrame, metrics: list[str], keys: list[str], half: Column) -> DataFrame:
    """(keys, metric, med, past, own, repeats): medians of all trials of a cell, and of those where ``half`` is false or true.

    The repeats of a cell come together as one list of their metrics and become rows
    after that, so a trial is exchanged once, not once per metric; medians are exact
    and need the repeats of one cell in memory.
    """
    got = df.groupBy(*keys).agg(F.collect_list(F.struct(half.alias("half"), *metrics)).alias("all"), F.count("*").alias("repeats"))
    got = got.withColumns({"past": F.filter("all", lambda t: ~t["half"]), "own": F.filter("all", lambda t: t["half"])})
    parts = ("med", "all"), ("past", "past"), ("own", "own")
    rows = F.array(*[F.struct(F.lit(m).alias("metric"), medians_of([F.col(f"{part}.{m}") for _, part in parts]).alias("three")) for m in metrics])
    return got.select(*keys, "repeats", F.inline(rows)).select(*keys, "repeats", "metric", *[F.col("three")[k].alias(name) for k, (name, _) in enumerate(parts)])


def medians_of(arrays: list[Column]) -> Column:
    """The median of each array's values, to six places (nulls left out; null for none)."""

    def middle(ranked: Column) -> Column:
        at = lambda up: F.try_element_at(ranked, F.floor((F.size(ranked) + up) / 2).cast("int"))
        return F.when(F.size(ranked) > 0, F.round((at(1) + at(2)) / 2, 6))

    return F.transform(F.array(*[F.array_compact(F.sort_array(a)) for a in arrays]), middle)


def with_own_past(cells: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, metric, med, mine): cells as history. A workload meets others by all their trials (``mine`` false), itself by its past half only."""
    both = F.array(F.struct(F.col("med").alias("med"), F.lit(False).alias("mine")), F.struct(F.col("past").alias("med"), F.lit(True).alias("mine")))
    return cells.select(*keys, "metric", F.inline(both)).where("med IS NOT NULL")


def ntile_bins(cells: DataFrame) -> DataFrame:
    """Rank deciles: bins of equal counts. Sorts all cells of a metric in one task, so it is meant for small repositories."""
    w = Window.partitionBy("metric").orderBy("med", "workload", "config")
    return cells.withColumn("bin", F.ntile(10).over(w))


def metric_distances(target: DataFrame, cells: DataFrame, value: str = "bin", normalize: bool = False, min_overlap: int = 1, keys: list[str] | None = None) -> DataFrame:
    """(metric, workload, dist, overlap) over the configurations that both have; with ``keys``, for every target of every system.

    The target has as many rows as trials, so it is the broadcast side up to the
    optimizer's limit. ``normalize`` takes the root of the mean instead of the sum, which
    doesn't favour workloads with fewer shared configurations.
    """
    keys = keys or []
    who = ["target"] if keys else []
    both = cells.join(target.select(*keys, *who, "metric", "config", F.col(value).alias("own")), [*keys, "metric", "config"])
    if who:
        both = both.where((F.col("workload") == F.col("target")) == F.col("mine"))
    square = F.pow(F.col(value) - F.col("own"), 2)
    out = both.groupBy(*keys, *who, "metric", "workload").agg(F.sqrt(F.avg(square) if normalize else F.sum(square)).alias("dist"), F.count("*").alias("overlap"))
    return out.where(F.col("overlap") >= min_overlap)


def workload_scores(distances: DataFrame, metrics: int | None = None, keys: list[str] | None = None) -> DataFrame:
    """Mean distance over the metrics (per ``keys``); with ``metrics``, workloads that lack one are left out."""
    out = distances.groupBy(*(keys or []), "workload").agg(F.avg("dist").alias("score"), F.count("*").alias("metrics"), F.sum("overlap").alias("overlap"))
    return out.where(F.col("metrics") == metrics) if metrics else out


def best_workload(scores: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """The workload of the least score; ties go to the first name."""
    return scores.groupBy(*(keys or [])).agg(F.min(F.struct(F.round("score", 9).alias("score"), F.col("workload"))).alias("b")).select(*(keys or []), "b.workload", "b.score")


def fill_by_regression(cells: DataFrame, grid: DataFrame) -> DataFrame:
    """Cells for every configuration of the grid: measured ones, and predictions of a Gaussian process per workload and metric for holes.

    One group per (workload, metric), whose size is the number of configurations of
    a workload: all measured cells are learnt from, with memory of their square.
    """
    from .gp import Posterior

    def fill(df: pd.DataFrame) -> pd.DataFrame:
        known, holes = df[df.med.notna()], df[df.med.isna()]
        if len(known) and len(holes):
            use = known
            x = np.array([list(map(float, c.split("-"))) for c in use.config])
            lo, span = x.min(axis=0), np.maximum(np.ptp(x, axis=0), 1)
            mean, sd = use.med.mean(), max(float(use.med.std(ddof=0)), 1e-9)
            gp = Posterior((x - lo) / span, (use.med.to_numpy() - mean) / sd, np.full(len(use), 0.1))
            z = np.array([list(map(float, c.split("-"))) for c in holes.config])
            holes = holes.assign(med=gp.predict((z - lo) / span)[0] * sd + mean)
        return pd.concat([known, holes])[["metric", "workload", "config", "med"]]

    everything = cells.select("metric", "workload").distinct().crossJoin(grid)
    rows = everything.join(cells.select("metric", "workload", "config", "med", "repeats"), ["metric", "workload", "config"], "left")
    return rows.groupBy("metric", "workload").applyInPandas(fill, "metric string, workload string, config string, med double")


def _cells(spark, d, metrics=KEPT):
    """Every workload of every system; odd lines stand for the trials of a new session, even ones for its past.

    A trial without system, workload or configuration has no cell. Said here, and not
    left to the joins to infer, edges, history and targets share one exchange.
    """
    keys = [*SYSTEM, "workload", "config"]
    named = trials(spark, d).where(" AND ".join(f"{k} IS NOT NULL" for k in keys))
    return halved_cells(named, metrics, keys, F.col("line") % 2 == 1)


def _edges(cells):
    return decile_edges(cells, [*SYSTEM, "metric"], "med").withColumn("edges", F.transform("edges", lambda e: F.round(e, 6)))


def _history(cells):
    return with_own_past(cells, [*SYSTEM, "workload", "config"])


def _target(cells):
    return cells.where("own IS NOT NULL").select(*SYSTEM, F.col("workload").alias("target"), "metric", "config", F.col("own").alias("med"))


def _binned(spark, d, metrics=KEPT):
    cells = _cells(spark, d, metrics)
    edges = _edges(cells)
    return decile_bins(_history(cells), edges, keys=SYSTEM), decile_bins(_target(cells), edges, keys=SYSTEM)


def _sessions(spark, d):
    """Every workload's odd lines as a session: numbered trials."""
    w = Window.partitionBy(*SYSTEM, "workload").orderBy("started", "trial_key")
    odd = trials(spark, d).where("line % 2 = 1").withColumn("seq", F.row_number().over(w))
    keys = [*SYSTEM, "target", "seq", "config"]
    return long_metrics(odd.withColumnRenamed("workload", "target").select(*keys, *KEPT), keys, KEPT)


#: Periods after which sessions are mapped again.
STEPS = (1, 5, 20, 60)


def map_sessions(sessions: DataFrame, cells: DataFrame, edges: DataFrame, steps: tuple[int, ...], keys: list[str]) -> DataFrame:
    """(keys, target, step, workload, score): the match of every session after so many trials.

    A trial counts for every step that is not before it, so all steps and sessions are one job.
    """
    spark = cells.sparkSession
    upto = F.broadcast(spark.createDataFrame([(s,) for s in steps], "step int"))
    who = [*keys, "target", "step"]
    seen = sessions.join(upto, F.col("seq") <= F.col("step")).groupBy(*who, "metric", "config").agg(F.round(F.percentile("value", 0.5), 6).alias("med"))
    own = decile_bins(seen, edges, keys=keys).select(*who, "metric", "config", F.col("bin").alias("own"))
    both = cells.select(*keys, "metric", "workload", "config", "mine", "bin").join(own, [*keys, "metric", "config"]).where((F.col("workload") == F.col("target")) == F.col("mine"))
    dist = both.groupBy(*who, "metric", "workload").agg(F.sqrt(F.avg(F.pow(F.col("bin") - F.col("own"), 2))).alias("dist"))
    return best_workload(dist.groupBy(*who, "workload").agg(F.avg("dist").alias("score")), who)


def match_stability(matches: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """Per session: the last step at which the match changed, and the share of steps that agree with the final one."""
    who = [*(keys or []), "target"]
    w = Window.partitionBy(*who).orderBy("step")
    final = F.last("workload").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    steps = matches.withColumns({"changed": F.coalesce(F.lag("workload").over(w) != F.col("workload"), F.lit(False)), "final": final})
    return steps.groupBy(*who).agg(F.max(F.when(F.col("changed"), F.col("step")).otherwise(0)).alias("last_change"), F.avg((F.col("workload") == F.col("final")).cast("double")).alias("agreement"))


def q_map_dynamic(spark, d):
    cells = _cells(spark, d)
    edges = _edges(cells)
    return map_sessions(_sessions(spark, d), decile_bins(_history(cells), edges, keys=SYSTEM), edges, STEPS, SYSTEM)


def _round(df, col="score"):
    return df.withColumn(col, F.round(col, 6))


def _matrix(spark, d):
    return halved_cells(trials(spark, d), KEPT, ["workload", "config"], F.lit(False)).select("metric", "workload", "config", "med", "repeats")


def _distances(spark, d, binned=True, normalize=True, metrics=KEPT, least=1):
    if binned:
        cells, target = _binned(spark, d, metrics)
        return metric_distances(target, cells, "bin", normalize, least, SYSTEM)
    cells = _cells(spark, d, metrics)
    return metric_distances(_target(cells), _history(cells), "med", normalize, least, SYSTEM)


def _map(spark, d, binned=True, normalize=True, metrics=KEPT, least=1):
    return workload_scores(_distances(spark, d, binned, normalize, metrics, least), len(metrics), [*SYSTEM, "target"])


_S = ", ".join(SYSTEM)
_BIN = "CAST(len(list_filter(edges, lambda e: e < med)) + 1 AS INT) AS bin"


def _cells_sql(metrics) -> str:
    return f"""WITH {TRIALS}, l AS ({long_sql([*SYSTEM, 'workload', 'config', 'line % 2 = 1 AS half'], metrics)}),
    c AS (SELECT {_S}, metric, workload, config, round(quantile_cont(value, 0.5), 6) AS med, round(quantile_cont(value, 0.5) FILTER (WHERE NOT half), 6) AS past, round(quantile_cont(value, 0.5) FILTER (WHERE half), 6) AS own, count(*) AS repeats FROM l GROUP BY {_S}, metric, workload, config),
    edges AS (SELECT {_S}, metric, list_transform(quantile_cont(med, [0.1,0.2,0.3,0.4,0.5,0.6,0.7,0.8,0.9]), lambda e: round(e, 6)) AS edges FROM c GROUP BY {_S}, metric),
    h AS (SELECT {_S}, metric, workload, config, med, false AS mine FROM c UNION ALL SELECT {_S}, metric, workload, config, past, true FROM c WHERE past IS NOT NULL),
    cb AS (SELECT h.*, {_BIN} FROM h JOIN edges USING ({_S}, metric))"""


def _sql(metrics=KEPT, how="avg", binned=True, least=1, tail="SELECT * REPLACE (round(score, 6) AS score) FROM scores") -> str:
    value = "bin" if binned else "med"
    return f"""{_cells_sql(metrics)},
    tc AS (SELECT {_S}, metric, workload AS target, config, own AS med FROM c WHERE own IS NOT NULL),
    tb AS (SELECT tc.*, {_BIN} FROM tc JOIN edges USING ({_S}, metric)),
    dist AS (SELECT {_S}, target, metric, workload, sqrt({how}(power(cb.{value} - tb.{value}, 2))) AS dist, count(*) AS overlap FROM cb JOIN tb USING ({_S}, metric, config) WHERE (workload = target) = mine GROUP BY {_S}, target, metric, workload HAVING count(*) >= {least}),
    scores AS (SELECT {_S}, target, workload, avg(dist) AS score FROM dist GROUP BY {_S}, target, workload HAVING count(*) = {len(metrics)})
    {tail}"""


_TOP = f"SELECT {_S}, target, workload, round(score, 6) AS score FROM scores QUALIFY row_number() OVER (PARTITION BY {_S}, target ORDER BY round(score, 9), workload) = 1"
_SESSIONS = f"""{_cells_sql(KEPT)},
    odd AS (SELECT {_S}, workload AS target, config, row_number() OVER (PARTITION BY {_S}, workload ORDER BY started, trial_key) AS seq, {', '.join(KEPT)} FROM trials WHERE line % 2 = 1),
    ol AS ({long_sql([*SYSTEM, 'target', 'seq', 'config'], KEPT, 'odd')}),
    seen AS (SELECT {_S}, target, step, metric, config, round(quantile_cont(value, 0.5), 6) AS med FROM ol JOIN (VALUES {', '.join(f'({k})' for k in STEPS)}) v(step) ON seq <= step GROUP BY {_S}, target, step, metric, config),
    own AS (SELECT seen.*, {_BIN} FROM seen JOIN edges USING ({_S}, metric)),
    dist AS (SELECT {_S}, target, step, metric, workload, sqrt(avg(power(cb.bin - own.bin, 2))) AS dist FROM cb JOIN own USING ({_S}, metric, config) WHERE (workload = target) = mine GROUP BY {_S}, target, step, metric, workload),
    scores AS (SELECT {_S}, target, step, workload, avg(dist) AS score FROM dist GROUP BY {_S}, target, step, workload),
    best AS (SELECT {_S}, target, step, workload, round(score, 9) AS score FROM scores QUALIFY row_number() OVER (PARTITION BY {_S}, target, step ORDER BY round(score, 9), workload) = 1)"""
_WHO = [*SYSTEM, "target"]

QUERIES = {
    "workload_matrix": (
        lambda s, d: _matrix(s, d),
        f"WITH {TRIALS}, x AS ({long_sql(['workload', 'config'], KEPT)}) SELECT metric, workload, config, round(quantile_cont(value, 0.5), 6) AS med, count(*) AS repeats FROM x GROUP BY 1, 2, 3",
    ),
    "decile_edges": (
        lambda s, d: _edges(_cells(s, d, METRICS)).select(*SYSTEM, "metric", F.posexplode("edges").alias("k", "edge")).withColumn("edge", F.round("edge", 3)),
        _sql(METRICS, tail=f"SELECT {_S}, metric, CAST(unnest(range(9)) AS INT) AS k, round(unnest(edges), 3) AS edge FROM edges"),
    ),
    "decile_bins": (
        lambda s, d: _binned(s, d)[0].groupBy(*SYSTEM, "metric", "workload", "mine", "bin").agg(F.count("*").alias("n")),
        _sql(tail=f"SELECT {_S}, metric, workload, mine, bin, count(*) AS n FROM cb GROUP BY ALL"),
    ),
    "ntile_bins": (
        lambda s, d: ntile_bins(_matrix(s, d)).groupBy("metric", "bin").agg(F.count("*").alias("n"), F.round(F.max("med"), 3).alias("most")),
        f"WITH {TRIALS}, x AS ({long_sql(['workload', 'config'], KEPT)}), cells AS (SELECT metric, workload, config, round(quantile_cont(value, 0.5), 6) AS med FROM x GROUP BY 1, 2, 3) SELECT metric, CAST(bin AS INT) AS bin, count(*) AS n, round(max(med), 3) AS most FROM (SELECT metric, med, ntile(10) OVER (PARTITION BY metric ORDER BY med, workload, config) AS bin FROM cells) GROUP BY 1, 2",
    ),
    "map_unbinned": (lambda s, d: _map(s, d, binned=False).select(*_WHO, "workload", F.round("score", 3).alias("score")), _sql(binned=False, tail="SELECT * REPLACE (round(score, 3) AS score) FROM scores")),
    "workload_distance": (
        lambda s, d: _distances(s, d, normalize=False).select(*_WHO, "metric", "workload", F.round("dist", 6).alias("dist"), "overlap"),
        _sql(how="sum", tail="SELECT * REPLACE (round(dist, 6) AS dist) FROM dist"),
    ),
    "workload_score": (lambda s, d: _round(_map(s, d, normalize=False).select(*_WHO, "workload", "score")), _sql(how="sum")),
    "workload_map": (lambda s, d: _round(best_workload(_map(s, d), _WHO)), _sql(tail=_TOP)),
    "map_overlap": (
        lambda s, d: _round(_map(s, d, least=8).select(*_WHO, "workload", "score", "overlap")),
        _sql(least=8, tail=f"SELECT {_S}, target, workload, round(avg(dist), 6) AS score, CAST(sum(overlap) AS BIGINT) AS overlap FROM dist GROUP BY {_S}, target, workload HAVING count(*) = {len(KEPT)}"),
    ),
    "map_all_metrics": (lambda s, d: _round(_map(s, d, metrics=METRICS).select(*_WHO, "workload", "score")), _sql(METRICS)),
    "map_dynamic": (lambda s, d: _round(q_map_dynamic(s, d)), _SESSIONS + f" SELECT {_S}, target, CAST(step AS INT) AS step, workload, round(score, 6) AS score FROM best"),
    "map_static": (lambda s, d: _round(q_map_dynamic(s, d).where("step = 1").drop("step")), _SESSIONS + f" SELECT {_S}, target, workload, round(score, 6) AS score FROM best WHERE step = 1"),
    "match_stability": (
        lambda s, d: match_stability(q_map_dynamic(s, d), SYSTEM),
        _SESSIONS + f""", o AS (SELECT {_S}, target, step, workload, lag(workload) OVER w AS before, last_value(workload) OVER (PARTITION BY {_S}, target ORDER BY step ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS final FROM best WINDOW w AS (PARTITION BY {_S}, target ORDER BY step))
        SELECT {_S}, target, CAST(max(CASE WHEN before <> workload THEN step ELSE 0 END) AS INT) AS last_change, avg(CASE WHEN workload = final THEN 1.0 ELSE 0.0 END) AS agreement FROM o GROUP BY {_S}, target""",
    ),
    "map_hit_rate": (
        lambda s, d: q_map_dynamic(s, d).groupBy("step").agg(F.sum((F.col("target") == F.col("workload")).cast("long")).alias("right"), F.count("*").alias("sessions")),
        _SESSIONS + " SELECT CAST(step AS INT) AS step, CAST(sum(CASE WHEN target = workload THEN 1 ELSE 0 END) AS BIGINT) AS right, count(*) AS sessions FROM best GROUP BY 1",
    ),
}
