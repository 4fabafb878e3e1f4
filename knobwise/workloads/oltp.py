"""Order-processing workload: five transactions, each as one batch over many terminals.

A nation stands for a warehouse, a market segment for a district.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..fixtures import table
from ..functions.scalar import uniform, uniform_col


def new_orders(customers: DataFrame, parts: DataFrame, n_parts: int, seed: int = 7) -> DataFrame:
    """Order lines: each customer orders 5 to 15 parts at their list price."""
    lines = customers.select("c_custkey", F.explode(F.sequence(F.lit(1), (F.lit(5) + F.floor(uniform_col(seed, "n", F.col("c_custkey")) * 11)).cast("int"))).alias("line"))
    lines = lines.withColumn("p_partkey", F.floor(uniform_col(seed, "p", F.col("c_custkey"), F.col("line")) * F.lit(n_parts)).cast("bigint"))
    return lines.join(parts.select("p_partkey", "p_retailprice"), "p_partkey").withColumn("quantity", (F.lit(1) + F.floor(uniform_col(seed, "q", F.col("c_custkey"), F.col("line")) * 10)).cast("int"))


def pay(customers: DataFrame, payments: DataFrame) -> DataFrame:
    """Customers with what they paid taken off their balance."""
    p = payments.groupBy("c_custkey").agg(F.sum("amount").alias("paid"))
    return customers.join(p, "c_custkey", "left").withColumn("paid", F.coalesce("paid", F.lit(0.0))).withColumn("c_acctbal", F.col("c_acctbal") - F.col("paid"))


def order_status(orders: DataFrame, lines: DataFrame) -> DataFrame:
    """The latest order of every customer with the count and sum of its lines."""
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_orderdate"), F.desc("o_orderkey"))
    last = orders.withColumn("nth", F.row_number().over(w)).where("nth = 1")
    per = lines.groupBy("l_orderkey").agg(F.count("*").alias("lines"), F.sum("l_extendedprice").alias("total"))
    return last.join(per, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_custkey", "o_orderkey", "o_orderstatus", F.coalesce("lines", F.lit(0)).alias("lines"), F.coalesce("total", F.lit(0.0)).alias("total"))


def deliver(orders: DataFrame, customers: DataFrame) -> DataFrame:
    """The oldest open order of every nation and segment, delivered: (nation, segment, order, amount)."""
    open_ = orders.where("o_orderstatus = 'O'").join(customers.select("c_custkey", "c_nationkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    return open_.groupBy("c_nationkey", "c_mktsegment").agg(F.min(F.struct("o_orderdate", "o_orderkey", "o_custkey", "o_totalprice")).alias("o")).select("c_nationkey", "c_mktsegment", "o.o_orderkey", "o.o_custkey", "o.o_totalprice")


def stock_level(orders: DataFrame, customers: DataFrame, lines: DataFrame, last: int = 20, threshold: float = 20.0) -> DataFrame:
    """Per nation: distinct parts of its last orders whose shipped quantity there is below a threshold."""
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("o_orderdate"), F.desc("o_orderkey"))
    recent = orders.join(customers.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).withColumn("nth", F.row_number().over(w)).where(F.col("nth") <= last)
    per = recent.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("c_nationkey", "l_partkey").agg(F.sum("l_quantity").alias("q"))
    return per.where(F.col("q") < threshold).groupBy("c_nationkey").agg(F.count("*").alias("low"))


def _t(s, d, n):
    return table(s, d, n)


def q_new(s, d):
    parts = _t(s, d, "part")
    out = new_orders(_t(s, d, "customer"), parts, parts.count())
    return out.groupBy("c_custkey").agg(F.count("*").alias("lines"), F.round(F.sum(F.col("quantity") * F.col("p_retailprice")), 2).alias("total"))


def q_pay(s, d):
    c = _t(s, d, "customer")
    paid = c.select("c_custkey", F.floor(uniform_col(7, "a", F.col("c_custkey")) * 500000) / 100).toDF("c_custkey", "amount")
    return pay(c, paid).groupBy("c_nationkey").agg(F.round(F.sum("paid"), 2).alias("paid"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


def _u(*parts: str) -> str:
    return uniform("concat_ws('|', 7, " + ", ".join(parts) + ")", False)


QUERIES = {
    "tpcc_new_order": (
        q_new,
        f"""WITH c AS (SELECT c_custkey, CAST(5 + floor({_u("'n'", 'c_custkey')} * 11) AS INT) AS n FROM customer), l AS (SELECT c_custkey, unnest(range(1, n + 1)) AS line FROM c),
        p AS (SELECT *, CAST(floor({_u("'p'", 'c_custkey', 'line')} * (SELECT count(*) FROM part)) AS BIGINT) AS p_partkey, CAST(1 + floor({_u("'q'", 'c_custkey', 'line')} * 10) AS INT) AS quantity FROM l)
        SELECT c_custkey, count(*) AS lines, round(sum(quantity * p_retailprice), 2) AS total FROM p JOIN part USING (p_partkey) GROUP BY 1""",
    ),
    "tpcc_payment": (q_pay, f"""WITH p AS (SELECT *, floor({_u("'a'", 'c_custkey')} * 500000) / 100 AS paid FROM customer) SELECT c_nationkey, round(sum(paid), 2) AS paid, round(sum(c_acctbal - paid), 2) AS balance FROM p GROUP BY 1"""),
    "tpcc_order_status": (
        lambda s, d: order_status(_t(s, d, "orders"), _t(s, d, "lineitem")).withColumn("total", F.round("total", 2)),
        """WITH o AS (SELECT * FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey DESC) = 1), l AS (SELECT l_orderkey, count(*) AS lines, sum(l_extendedprice) AS total FROM lineitem GROUP BY 1)
        SELECT o_custkey, o_orderkey, o_orderstatus, coalesce(lines, 0) AS lines, round(coalesce(total, 0.0), 2) AS total FROM o LEFT JOIN l ON l_orderkey = o_orderkey""",
    ),
    "tpcc_delivery": (
        lambda s, d: deliver(_t(s, d, "orders"), _t(s, d, "customer")),
        "SELECT c_nationkey, c_mktsegment, o_orderkey, o_custkey, o_totalprice FROM orders JOIN customer ON c_custkey = o_custkey WHERE o_orderstatus = 'O' QUALIFY row_number() OVER (PARTITION BY c_nationkey, c_mktsegment ORDER BY o_orderdate, o_orderkey) = 1",
    ),
    "tpcc_stock_level": (
        lambda s, d: stock_level(_t(s, d, "orders"), _t(s, d, "customer"), _t(s, d, "lineitem")),
        """WITH r AS (SELECT c_nationkey, o_orderkey FROM orders JOIN customer ON c_custkey = o_custkey QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY o_orderdate DESC, o_orderkey DESC) <= 20), p AS (SELECT c_nationkey, l_partkey, sum(l_quantity) AS q FROM r JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1, 2)
        SELECT c_nationkey, count(*) AS low FROM p WHERE q < 20 GROUP BY 1""",
    ),
}
