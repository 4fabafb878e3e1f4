"""Generic operators that work around the methods needs: scans, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..fixtures import TRIALS, WITH_TRIALS, long_metrics, table, trials
from ..functions.scalar import normal_cdf, normal_cdf_sql
from .baselines import latin_hypercube_array
from .lasso import lasso_path


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str) -> DataFrame:
    """Rows of left with the latest value of right at or before their time.

    Both sides go through one exchange by key and one sort; a window carries the
    last value along. No pairs are made.
    """
    l = left.select(key, F.col(ts).alias("__t"), F.lit(1).alias("__s"), F.struct(*left.columns).alias("__l"), F.lit(None).cast(right.schema[value].dataType).alias("__v"))
    r = right.select(key, F.col(ts).alias("__t"), F.lit(0).alias("__s"), F.lit(None).cast(l.schema["__l"].dataType).alias("__l"), F.col(value).alias("__v"))
    w = Window.partitionBy(key).orderBy("__t", "__s").rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r).withColumn("__last", F.last("__v", ignorenulls=True).over(w))
    return both.where("__s = 1").select("__l.*", F.col("__last").alias(value))


def interval_join(points: DataFrame, periods: DataFrame, ts: str, start: str, end: str, cell_seconds: int) -> DataFrame:
    """Points inside [start, end): an equal join on cells of time with the exact bounds as a residual; periods may span cells."""
    cell = lambda c: F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / cell_seconds)
    last = F.floor((F.unix_seconds(F.col(end).cast("timestamp")) - 1) / cell_seconds)
    p = periods.withColumn("__c", F.explode(F.sequence(cell(start), F.greatest(cell(start), last))))
    return points.withColumn("__c", cell(ts)).join(p, "__c").where((F.col(ts) >= F.col(start)) & (F.col(ts) < F.col(end))).drop("__c")


def euclid(a, b):
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y).cast("double") * (x - y).cast("double")), F.lit(0.0), lambda s, v: s + v))


def weighted_median(df: DataFrame, keys: list[str], value: str, weight: str) -> DataFrame:
    """Grouped median with weights, as a grouped-map function; one group at a time has to fit into a worker."""

    def med(g: pd.DataFrame) -> pd.DataFrame:
        s = g.sort_values(value, kind="stable")
        c = s[weight].cumsum()
        return pd.DataFrame([[*s.iloc[0][keys], float(s[value].iloc[int(np.searchsorted(c.to_numpy(), c.iloc[-1] / 2))])]], columns=[*keys, "median"])

    kinds = ", ".join(f"{k} {df.schema[k].dataType.simpleString()}" for k in keys)
    return df.select(*keys, value, weight).groupBy(*keys).applyInPandas(med, f"{kinds}, median double")


@F.pandas_udf(T.DoubleType())
def normal_cdf_arrow(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    """The same approximation on Arrow batches."""
    from ..functions.scalar import CDF_B, CDF_P, INV_ROOT_2PI

    for z in batches:
        a = z.abs()
        t = 1 / (1 + CDF_P * a)
        tail = INV_ROOT_2PI * np.exp(-a * a / 2) * sum(b * t ** (i + 1) for i, b in enumerate(CDF_B))
        yield (1 - tail).where(z >= 0, tail)


def register_functions(spark) -> None:
    """SQL names: a scalar function in SQL itself, and a table function for Latin hypercubes."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION clamp_knob(v DOUBLE, lo DOUBLE, hi DOUBLE) RETURNS DOUBLE RETURN least(greatest(v, lo), hi)")

    @F.udtf(returnType="i int, knob int, value double")
    class Lhs:
        def eval(self, n: int, d: int, seed: int):
            x = latin_hypercube_array(n, d, seed)
            for i in range(n):
                for k in range(d):
                    yield i, k, float(x[i, k])

    spark.udtf.register("lhs_tvf", Lhs)

    @F.udtf(returnType="step int, penalty double, feature int, weight double")
    class LassoPath:
        """Of rows (a, b, value): cross products of features a and b, with the target where b is null; one partition holds them all, features squared."""

        def __init__(self):
            self.cells = []

        def eval(self, row: Row):
            self.cells.append((row["a"], row["b"], row["value"]))

        def terminate(self):
            d = max((a for a, _, _ in self.cells), default=-1) + 1
            xx, xy = np.eye(d), np.zeros(d)
            for a, b, v in self.cells:
                if b is None:
                    xy[a] = v
                else:
                    xx[a, b] = xx[b, a] = v
            if d:
                penalties, path = lasso_path(xx, xy, 20)
                for i, p in enumerate(penalties):
                    for k in range(d):
                        yield i, float(p), k, float(path[i, k])

    spark.udtf.register("lasso_path_tvf", LassoPath)


def _ev(s, d):
    return table(s, d, "events")


def _r(*cols, n=4):
    return [F.round(c, n).alias(c) for c in cols]


def q_udtf(s, d):
    register_functions(s)
    return s.sql("SELECT knob, count(*) AS n, count(DISTINCT floor(value * 10)) AS strata, clamp_knob(max(value), 0.0D, 0.5D) AS capped FROM lhs_tvf(10, 3, 5) GROUP BY knob")


def q_lasso_tvf(s, d):
    """Path of an orthonormal design: products of the target with three features, features not correlated."""
    register_functions(s)
    return s.sql("SELECT step, feature, round(weight, 6) AS weight FROM lasso_path_tvf(TABLE(SELECT * FROM VALUES (0, CAST(NULL AS INT), 0.8D), (1, NULL, -0.4D), (2, NULL, 0.1D) AS g(a, b, value)) WITH SINGLE PARTITION)")


def q_knn(s, d):
    v = table(s, d, "embeddings")
    probe = v.where("vec_id = 0").select(F.col("embedding").alias("p"))
    return v.crossJoin(F.broadcast(probe)).select("vec_id", F.round(euclid("embedding", "p"), 5).alias("dist"))  # one probe row


def nearest_rows(probes: DataFrame, rows: DataFrame, key: str, vector: str, k: int, block: int = 1024) -> DataFrame:
    """(probe, key, dist, place): the k nearest other rows of every probe, exactly; ties by key, rows without a vector left out.

    Probes and rows are packed into blocks of about ``block`` vectors, block meets
    block, and only k rows for each probe leave a pair of blocks.
    """

    def packed(df: DataFrame, keys: str, vectors: str) -> DataFrame:
        df = df.where(F.col(vector).isNotNull())
        blocks = max(1, -(-df.count() // block))
        return df.groupBy(F.pmod(F.xxhash64(key), F.lit(blocks)).alias("__b")).agg(F.collect_list(key).alias(keys), F.collect_list(vector).alias(vectors)).drop("__b")

    def meet(batches):
        for batch in batches:
            for pair in batch.itertuples():
                ids, x = np.asarray(pair.ids), np.stack(pair.x)
                for probe, own in zip(pair.probes, pair.p, strict=True):
                    dist = np.round(np.sqrt(((x - own).astype(float) ** 2).sum(axis=1)), 5)
                    order = np.lexsort((ids, dist))
                    best = order[ids[order] != probe][:k]
                    yield pd.DataFrame({"probe": probe, key: ids[best], "dist": dist[best]})

    pairs = packed(probes, "probes", "p").crossJoin(packed(rows, "ids", "x"))  # blocks, not rows
    found = pairs.repartition(pairs.sparkSession.sparkContext.defaultParallelism).mapInPandas(meet, f"probe long, {key} long, dist double")
    w = Window.partitionBy("probe").orderBy("dist", key)
    return found.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k)


def q_asof(s, d):
    conf = table(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.col("o_orderkey").alias("config")).groupBy("k", "ts").agg(F.max("config").alias("config"))
    reads = table(s, d, "lineitem").select((F.col("l_orderkey") % 1500).alias("k"), F.col("l_shipdate").alias("ts"), "l_linenumber")
    return asof_join(reads, conf, "k", "ts", "config").groupBy("k").agg(F.count("*").alias("n"), F.count("config").alias("matched"), F.sum("config").alias("total"))


def q_interval(s, d):
    p = s.range(720).select(F.col("id").alias("period"), F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, cast(id as int))").alias("start"), F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, cast(id as int), 45)").alias("end"))
    return interval_join(_ev(s, d), p, "ts", "start", "end", 3600).groupBy("period").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def q_range_join(s, d):
    """Decile bins by a range condition on the table of edges: the same as by the array of edges."""
    edges = _ev(s, d).agg(F.percentile("value", F.array(*[F.lit(k / 10) for k in range(1, 10)])).alias("e"))
    low = edges.select(F.posexplode(F.concat(F.array(F.lit(float("-inf"))), "e")).alias("i", "lo"))
    high = edges.select(F.posexplode(F.concat("e", F.array(F.lit(float("inf"))))).alias("i", "hi"))
    b = F.broadcast(low.join(high, "i"))  # ten rows
    return _ev(s, d).join(b, (F.col("value") > F.col("lo")) & (F.col("value") <= F.col("hi"))).groupBy((F.col("i") + 1).alias("bin")).agg(F.count("*").alias("n"))


def q_window_range(s, d):
    w = Window.partitionBy("event_type").orderBy(F.unix_seconds(F.col("ts").cast("timestamp"))).rangeBetween(-3600, 0)
    return _ev(s, d).select("event_id", F.round(F.sum("value").over(w), 4).alias("hour_sum"))


def _agg(s, d, how):
    t = trials(s, d)
    g = {"rollup": t.rollup("dbms", "version", "hardware"), "cube": t.cube("dbms", "version")}[how]
    return g.agg(F.round(F.avg("latency"), 5).alias("latency"), F.count("*").alias("n"), F.grouping_id().cast("int").alias("level"))


def q_grouping_sets(s, d):
    return trials(s, d).groupingSets([["dbms", "version"], ["hardware"], []], "dbms", "version", "hardware").agg(F.round(F.avg("latency"), 5).alias("latency"), F.count("*").alias("n"))


def _ranks(s, d):
    w = Window.partitionBy("dbms").orderBy("mem_l")
    rows = Window.partitionBy("dbms").orderBy("mem_l", "trial_key")
    t = trials(s, d).select("dbms", "mem_l", "trial_key", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"), F.ntile(4).over(rows).alias("nt"), F.row_number().over(rows).alias("rn"))
    return t.groupBy("dbms", "mem_l").agg(F.min("r").alias("r"), F.min("dr").alias("dr"), F.round(F.min("pr"), 6).alias("pr"), F.round(F.min("cd"), 6).alias("cd"), F.sum("nt").alias("nt"), F.max("rn").alias("rn"))


def _offset(s, d):
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    full = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    n = F.coalesce(F.length("text"), F.lit(0))
    return table(s, d, "conversations").select("conv_id", "turn", (n - F.coalesce(F.lag(n).over(w), F.lit(0))).alias("change"), F.coalesce(F.lead("role").over(w), F.lit("end")).alias("next_role"), F.first("role").over(full).alias("first_role"), F.last("role").over(full).alias("last_role"), F.nth_value("role", 2).over(full).alias("second_role"))


_E9 = "[0.1,0.2,0.3,0.4,0.5,0.6,0.7,0.8,0.9]"
QUERIES = {
    "scan_parquet": (
        lambda s, d: table(s, d, "lineitem").where("l_shipdate < DATE '1998-01-01'").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity")),
        "SELECT count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem WHERE l_shipdate < DATE '1998-01-01'",
    ),
    "project_filter": (
        lambda s, d: table(s, d, "lineitem").where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "N")).select("l_orderkey", "l_linenumber", F.ceil(F.col("l_quantity") / 10).cast("int").alias("mem"), F.when(F.col("l_discount") > 0.05, "high").otherwise("low").alias("disc"), F.round(F.col("l_extendedprice"), 2).alias("price")),
        "SELECT l_orderkey, l_linenumber, CAST(ceil(l_quantity / 10) AS INT) AS mem, CASE WHEN l_discount > 0.05 THEN 'high' ELSE 'low' END AS disc, round(l_extendedprice, 2) AS price FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'N')",
    ),
    "null_handling": (
        lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left").groupBy("source").agg(F.count("*").alias("n"), F.count("quality").alias("known"), F.sum(F.coalesce("quality", F.lit(0))).alias("good"), F.sum(F.col("quality").eqNullSafe(None).cast("long")).alias("unknown"), F.round(F.try_divide(F.sum("quality"), F.count("quality")), 6).alias("share")),
        "SELECT source, count(*) AS n, count(quality) AS known, CAST(sum(coalesce(quality, 0)) AS BIGINT) AS good, count(*) - count(quality) AS unknown, round(sum(quality) / nullif(count(quality), 0), 6) AS share FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1",
    ),
    "knob_ranges": (
        lambda s, d: long_metrics(trials(s, d), ["dbms"], ["mem", "log", "disc", "tax"]).groupBy("dbms", F.col("metric").alias("knob")).agg(*[f(c).alias(n) for f, c, n in ((F.min, "value", "lo"), (F.max, "value", "hi"), (F.countDistinct, "value", "levels"))]),
        f"WITH {TRIALS}, x AS (SELECT dbms, unnest(['mem', 'log', 'disc', 'tax']) AS knob, unnest([mem, log, disc, tax]) AS value FROM trials) SELECT dbms, knob, min(value) AS lo, max(value) AS hi, count(DISTINCT value) AS levels FROM x GROUP BY 1, 2",
    ),
    "join_inner": (
        lambda s, d: table(s, d, "lineitem").join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity")),
        "SELECT p_brand, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
    ),
    "join_left": (
        lambda s, d: table(s, d, "customer").join(table(s, d, "orders").where("o_orderdate < DATE '1996-01-01'"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")),
        "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_orderdate < DATE '1996-01-01' GROUP BY 1",
    ),
    "join_full": (
        lambda s, d: table(s, d, "supplier").groupBy("s_nationkey").agg(F.count("*").alias("suppliers")).join(table(s, d, "customer").groupBy("c_nationkey").agg(F.count("*").alias("customers")), F.col("s_nationkey") == F.col("c_nationkey"), "full").select(F.coalesce("s_nationkey", "c_nationkey").alias("nation"), "suppliers", "customers"),
        "SELECT coalesce(s_nationkey, c_nationkey) AS nation, suppliers, customers FROM (SELECT s_nationkey, count(*) AS suppliers FROM supplier GROUP BY 1) FULL JOIN (SELECT c_nationkey, count(*) AS customers FROM customer GROUP BY 1) ON s_nationkey = c_nationkey",
    ),
    "join_semi": (
        lambda s, d: table(s, d, "orders").join(table(s, d, "lineitem").where("l_quantity > 45"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").groupBy("o_orderstatus").agg(F.count("*").alias("n")),
        "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity > 45) GROUP BY 1",
    ),
    "join_anti": (
        lambda s, d: table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").groupBy("o_orderstatus").agg(F.count("*").alias("n")),
        "SELECT o_orderstatus, count(*) AS n FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey) GROUP BY 1",
    ),
    "join_cross": (
        lambda s, d: table(s, d, "nation").crossJoin(F.broadcast(table(s, d, "region"))).groupBy("r_name").agg(F.count("*").alias("n"), F.sum(F.abs(F.col("n_regionkey") - F.col("r_regionkey"))).alias("off")),
        "SELECT r_name, count(*) AS n, CAST(sum(abs(n_regionkey - r_regionkey)) AS BIGINT) AS off FROM nation, region GROUP BY 1",
    ),
    "join_range": (q_range_join, f"WITH e AS (SELECT quantile_cont(value, {_E9}) AS e FROM events) SELECT CAST(len(list_filter(e, lambda x: x < value)) + 1 AS INT) AS bin, count(*) AS n FROM events, e GROUP BY 1"),
    "join_asof": (
        q_asof,
        """WITH c AS (SELECT o_custkey AS k, o_orderdate AS ts, max(o_orderkey) AS config FROM orders GROUP BY 1, 2), r AS (SELECT l_orderkey % 1500 AS k, l_shipdate AS ts FROM lineitem)
        SELECT r.k, count(*) AS n, count(config) AS matched, CAST(sum(config) AS BIGINT) AS total FROM r ASOF LEFT JOIN c ON r.k = c.k AND r.ts >= c.ts GROUP BY 1""",
    ),
    "join_interval": (
        q_interval,
        "WITH p AS (SELECT i AS period, TIMESTAMP '2024-01-01' + i * INTERVAL 1 HOUR AS s, TIMESTAMP '2024-01-01' + i * INTERVAL 1 HOUR + INTERVAL 45 MINUTE AS e FROM range(720) r(i)) SELECT period, count(*) AS n, round(sum(value), 4) AS total FROM events JOIN p ON ts >= s AND ts < e GROUP BY 1",
    ),
    "agg_basic": (
        lambda s, d: trials(s, d).groupBy("dbms").agg(F.count("*").alias("n"), F.round(F.sum("latency"), 2).alias("total"), F.round(F.avg("latency"), 5).alias("mean"), F.round(F.min("latency"), 6).alias("least"), F.round(F.max("latency"), 6).alias("most"), F.sum((F.col("mem_l") == 5).cast("long")).alias("full")),
        f"{WITH_TRIALS} SELECT dbms, count(*) AS n, round(sum(latency), 2) AS total, round(avg(latency), 5) AS mean, round(min(latency), 6) AS least, round(max(latency), 6) AS most, count(*) FILTER (mem_l = 5) AS \"full\" FROM trials GROUP BY 1",
    ),
    "agg_distinct": (lambda s, d: trials(s, d).groupBy("dbms", "version").agg(F.countDistinct("config").alias("configs"), F.countDistinct("workload").alias("workloads")), f"{WITH_TRIALS} SELECT dbms, version, count(DISTINCT config) AS configs, count(DISTINCT workload) AS workloads FROM trials GROUP BY 1, 2"),
    "agg_stats": (
        lambda s, d: trials(s, d).groupBy("workload").agg(*[F.round(c, 5).alias(n) for n, c in (("sd", F.stddev_pop("latency")), ("var", F.var_samp("latency")), ("corr", F.corr("mem", "latency")), ("cov", F.covar_pop("mem", "latency")), ("slope", F.regr_slope("latency", "mem")), ("icept", F.regr_intercept("latency", "mem")))]),
        f"{WITH_TRIALS} SELECT workload, round(stddev_pop(latency), 5) AS sd, round(var_samp(latency), 5) AS var, round(corr(mem, latency), 5) AS corr, round(covar_pop(mem, latency), 5) AS cov, round(regr_slope(latency, mem), 5) AS slope, round(regr_intercept(latency, mem), 5) AS icept FROM trials GROUP BY 1",
    ),
    "agg_percentiles": (
        lambda s, d: _ev(s, d).groupBy("event_type").agg(F.round(F.median("value"), 4).alias("p50"), F.round(F.percentile("value", 0.9), 4).alias("p90"), F.round(F.percentile("value", 0.99), 4).alias("p99")),
        "SELECT event_type, round(median(value), 4) AS p50, round(quantile_cont(value, 0.9), 4) AS p90, round(quantile_cont(value, 0.99), 4) AS p99 FROM events GROUP BY 1",
    ),
    "agg_approx": (lambda s, d: _ev(s, d).groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.01).alias("users"), F.percentile_approx("value", 0.99, 10_000).alias("p99")), None),
    "agg_pivot": (
        lambda s, d: trials(s, d).groupBy("workload").pivot("mem_l", [1, 2, 3, 4, 5]).agg(F.round(F.avg("latency"), 5)).toDF("workload", *[f"mem_{i}" for i in range(1, 6)]),
        f"{WITH_TRIALS} SELECT workload, " + ", ".join(f"round(avg(latency) FILTER (mem_l = {i}), 5) AS mem_{i}" for i in range(1, 6)) + " FROM trials GROUP BY 1",
    ),
    "agg_rollup": (lambda s, d: _agg(s, d, "rollup"), f"{WITH_TRIALS} SELECT dbms, version, hardware, round(avg(latency), 5) AS latency, count(*) AS n, CAST(grouping_id(dbms, version, hardware) AS INT) AS level FROM trials GROUP BY ROLLUP (dbms, version, hardware)"),
    "agg_cube": (lambda s, d: _agg(s, d, "cube"), f"{WITH_TRIALS} SELECT dbms, version, round(avg(latency), 5) AS latency, count(*) AS n, CAST(grouping_id(dbms, version) AS INT) AS level FROM trials GROUP BY CUBE (dbms, version)"),
    "agg_grouping_sets": (q_grouping_sets, f"{WITH_TRIALS} SELECT dbms, version, hardware, round(avg(latency), 5) AS latency, count(*) AS n FROM trials GROUP BY GROUPING SETS ((dbms, version), (hardware), ())"),
    "win_rank": (
        _ranks,
        f"""WITH {TRIALS}, t AS (SELECT dbms, mem_l, rank() OVER w AS r, dense_rank() OVER w AS dr, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd, ntile(4) OVER x AS nt, row_number() OVER x AS rn FROM trials WINDOW w AS (PARTITION BY dbms ORDER BY mem_l), x AS (PARTITION BY dbms ORDER BY mem_l, trial_key))
        SELECT dbms, mem_l, CAST(min(r) AS INT) AS r, CAST(min(dr) AS INT) AS dr, round(min(pr), 6) AS pr, round(min(cd), 6) AS cd, CAST(sum(nt) AS BIGINT) AS nt, CAST(max(rn) AS INT) AS rn FROM t GROUP BY 1, 2""",
    ),
    "win_offset": (
        _offset,
        """SELECT conv_id, turn, CAST(coalesce(length(text), 0) - coalesce(lag(coalesce(length(text), 0)) OVER w, 0) AS INT) AS change, coalesce(lead(role) OVER w, 'end') AS next_role, first_value(role) OVER f AS first_role, last_value(role) OVER f AS last_role, nth_value(role, 2) OVER f AS second_role
        FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text), f AS (PARTITION BY conv_id ORDER BY turn, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""",
    ),
    "win_running_best": (
        lambda s, d: _ev(s, d).select("event_id", F.round(F.min("value").over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, 0)), 4).alias("best")),
        "SELECT event_id, round(min(value) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING), 4) AS best FROM events",
    ),
    "win_sliding": (
        lambda s, d: _ev(s, d).select("event_id", F.round(F.avg("value").over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(-4, 0)), 4).alias("mean5")),
        "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts ROWS 4 PRECEDING), 4) AS mean5 FROM events",
    ),
    "win_range": (q_window_range, "WITH e AS (SELECT event_id, event_type, value, CAST(floor(epoch(ts)) AS BIGINT) AS sec FROM events) SELECT event_id, round(sum(value) OVER (PARTITION BY event_type ORDER BY sec RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW), 4) AS hour_sum FROM e"),
    "topk_global": (lambda s, d: trials(s, d).select("trial_key", F.round("latency", 6).alias("latency")).orderBy("latency", "trial_key").limit(10), f"{WITH_TRIALS} SELECT trial_key, round(latency, 6) AS latency FROM trials ORDER BY 2, 1 LIMIT 10"),
    "topk_per_group": (
        lambda s, d: trials(s, d).select("workload", "trial_key", F.round("latency", 6).alias("latency")).withColumn("nth", F.row_number().over(Window.partitionBy("workload").orderBy("latency", "trial_key"))).where("nth <= 3"),
        f"{WITH_TRIALS}, r AS (SELECT workload, trial_key, round(latency, 6) AS latency FROM trials) SELECT *, CAST(row_number() OVER (PARTITION BY workload ORDER BY latency, trial_key) AS INT) AS nth FROM r QUALIFY nth <= 3",
    ),
    "set_union": (lambda s, d: _configs(s, d, "F").union(_configs(s, d, "O")).distinct(), f"{WITH_TRIALS} SELECT workload, config FROM trials WHERE version = 'F' UNION SELECT workload, config FROM trials WHERE version = 'O'"),
    "set_intersect": (lambda s, d: _configs(s, d, "F").intersect(_configs(s, d, "O")), f"{WITH_TRIALS} SELECT workload, config FROM trials WHERE version = 'F' INTERSECT SELECT workload, config FROM trials WHERE version = 'O'"),
    "set_except": (lambda s, d: _configs(s, d, "F").exceptAll(_configs(s, d, "O")), f"{WITH_TRIALS} SELECT workload, config FROM trials WHERE version = 'F' EXCEPT ALL SELECT workload, config FROM trials WHERE version = 'O'"),
    "fn_math": (
        lambda s, d: _ev(s, d).select("event_id", F.round(F.exp(-F.col("value") / 100), 6).alias("e"), F.round(F.log(F.col("value") + 1), 6).alias("l"), F.round(F.sqrt("value"), 6).alias("r"), F.round(F.pow("value", 1.5), 3).alias("p"), F.floor("value").alias("f"), F.greatest("value", F.lit(50.0)).alias("g"), F.pmod("event_id", F.lit(7)).alias("m")),
        "SELECT event_id, round(exp(-value / 100), 6) AS e, round(ln(value + 1), 6) AS l, round(sqrt(value), 6) AS r, round(power(value, 1.5), 3) AS p, CAST(floor(value) AS BIGINT) AS f, greatest(value, 50.0) AS g, event_id % 7 AS m FROM events",
    ),
    "fn_string": (
        lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://([^/]+)", 2).alias("host"), F.element_at(F.split("url", "/"), -1).alias("last"), F.md5("url").alias("md5"), F.concat_ws("-", F.lit("p"), F.col("page_id").cast("string")).alias("name"), F.upper(F.substring("url", 1, 4)).alias("up")),
        "SELECT page_id, regexp_extract(url, '^([a-z]+)://([^/]+)', 2) AS host, string_split(url, '/')[-1] AS last, md5(url) AS md5, concat_ws('-', 'p', page_id) AS name, upper(substr(url, 1, 4)) AS up FROM pages",
    ),
    "fn_date": (
        lambda s, d: table(s, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").cast("date").alias("month")).agg(F.count("*").alias("n"), F.min(F.datediff(F.lit("2001-12-31"), "o_orderdate")).alias("age"), F.max(F.dayofweek("o_orderdate")).alias("dow")),
        "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, CAST(min(datediff('day', CAST(o_orderdate AS DATE), DATE '2001-12-31')) AS INT) AS age, CAST(max(dayofweek(o_orderdate) + 1) AS INT) AS dow FROM orders GROUP BY 1",
    ),
    "fn_array": (
        lambda s, d: table(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x), F.lit(0.0), lambda a, b: a + b), 4).alias("norm"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_position(F.transform("embedding", lambda x: x == F.array_max("embedding")), True).alias("top")),
        "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS positive, CAST(list_position(embedding, list_max(embedding)) AS BIGINT) AS top FROM embeddings",
    ),
    "fn_map": (
        lambda s, d: _ev(s, d).groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.size(F.map_keys("m")).alias("kinds"), F.coalesce(F.element_at(F.transform_values("m", lambda k, v: v * 2), "click"), F.lit(0)).alias("clicks2")),
        "SELECT user_id, CAST(count(DISTINCT event_type) AS INT) AS kinds, 2 * count(*) FILTER (event_type = 'click') AS clicks2 FROM events GROUP BY 1",
    ),
    "fn_json": (
        lambda s, d: _ev(s, d).select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "k int")["k"].alias("k2"), F.to_json(F.struct("event_type")).alias("js")),
        "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS k, CAST(json_extract_string(props, '$.k') AS INT) AS k2, '{\"event_type\":\"' || event_type || '\"}' AS js FROM events",
    ),
    "vec_distance": (q_knn, "SELECT e.vec_id, round(sqrt(list_sum(list_transform(list_zip(e.embedding, p.embedding), lambda z: CAST(z[1] - z[2] AS DOUBLE) * CAST(z[1] - z[2] AS DOUBLE)))), 5) AS dist FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0) p"),
    "vec_knn": (
        lambda s, d: nearest_rows(table(s, d, "embeddings").where("vec_id % 20 = 0"), table(s, d, "embeddings"), "vec_id", "embedding", 5),
        "WITH p AS (SELECT vec_id AS probe, embedding AS own FROM embeddings WHERE vec_id % 20 = 0), x AS (SELECT probe, vec_id, round(sqrt(list_sum(list_transform(list_zip(embedding, own), lambda z: CAST(z[1] - z[2] AS DOUBLE) * CAST(z[1] - z[2] AS DOUBLE)))), 5) AS dist FROM embeddings, p WHERE vec_id <> probe) SELECT probe, vec_id, dist, CAST(row_number() OVER (PARTITION BY probe ORDER BY dist, vec_id) AS INT) AS place FROM x QUALIFY place <= 5",
    ),
    "udf_scalar": (
        lambda s, d: _ev(s, d).select("event_id", F.round(normal_cdf_arrow((F.col("value") - 50) / 50), 6).alias("arrow"), F.round(normal_cdf((F.col("value") - 50) / 50), 6).alias("native")),
        f"SELECT event_id, round({normal_cdf_sql('((value - 50) / 50)')}, 6) AS arrow, round({normal_cdf_sql('((value - 50) / 50)')}, 6) AS native FROM events",
    ),
    "udaf_group": (
        lambda s, d: weighted_median(_ev(s, d).withColumn("w", F.lit(1.0)), ["event_type"], "value", "w").withColumn("median", F.round("median", 4)),
        "SELECT event_type, round(quantile_disc(value, 0.5), 4) AS median FROM events GROUP BY 1",
    ),
    "udtf_lasso_path": (
        q_lasso_tvf,
        "WITH g(feature, xy) AS (VALUES (0, 0.8::DOUBLE), (1, -0.4), (2, 0.1)), p AS (SELECT i AS step, 0.8 * power(0.001::DOUBLE, i / 19.0) AS penalty FROM range(20) r(i)) SELECT CAST(step AS INT) AS step, CAST(feature AS INT) AS feature, round(sign(xy) * greatest(abs(xy) - penalty, 0), 6)::DOUBLE AS weight FROM g, p",
    ),
    "udtf_lhs": (q_udtf, "SELECT CAST(k AS INT) AS knob, 10::BIGINT AS n, 10::BIGINT AS strata, 0.5::DOUBLE AS capped FROM range(3) r(k)"),
}


def _configs(s, d, version):
    return trials(s, d).where(F.col("version") == version).select("workload", "config")
