"""Decision-support workload: twenty-two queries on the given star schema.

The text of each query is plain SQL, which Catalyst decorrelates and plans; where a
column of the benchmark is missing here, the query keeps its shape on what there is.
Every ordered query ends in a key, so results don't depend on ties.
"""

from __future__ import annotations

import re
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")
REVENUE = "l_extendedprice * (1 - l_discount)"
#: Distinct (part, supplier) pairs with their least unit price and shipped quantity stand for the missing table of offers.
OFFERS = "(SELECT l_partkey AS ps_partkey, l_suppkey AS ps_suppkey, min(l_extendedprice / l_quantity) AS ps_cost, sum(l_quantity) AS ps_quantity FROM lineitem GROUP BY l_partkey, l_suppkey)"

TEXTS = {
    "tpch_q01": f"""SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS sum_qty, round(sum(l_extendedprice), 2) AS sum_base, round(sum({REVENUE}), 2) AS sum_disc, round(sum({REVENUE} * (1 + l_tax)), 2) AS sum_charge,
        round(avg(l_quantity), 6) AS avg_qty, round(avg(l_extendedprice), 4) AS avg_price, round(avg(l_discount), 6) AS avg_disc, count(*) AS n FROM lineitem WHERE l_shipdate <= DATE '2001-08-01' GROUP BY l_returnflag, l_linestatus""",
    "tpch_q02": f"""WITH offers AS (SELECT ps_partkey, ps_suppkey, ps_cost, s_name, s_acctbal, n_name FROM {OFFERS} ps JOIN supplier ON s_suppkey = ps_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'EUROPE')
        SELECT p_partkey, p_brand, s_name, n_name, round(ps_cost, 4) AS cost FROM part JOIN offers ON ps_partkey = p_partkey WHERE p_size = 15 AND ps_cost = (SELECT min(o.ps_cost) FROM offers o WHERE o.ps_partkey = p_partkey) ORDER BY s_acctbal DESC, n_name, s_name, p_partkey LIMIT 100""",
    "tpch_q03": f"""SELECT l_orderkey, CAST(o_orderdate AS DATE) AS o_orderdate, round(sum({REVENUE}), 2) AS revenue FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey
        WHERE c_mktsegment = 'BUILDING' AND o_orderdate < DATE '1998-03-15' AND l_shipdate > DATE '1998-03-15' GROUP BY l_orderkey, o_orderdate ORDER BY revenue DESC, l_orderkey LIMIT 10""",
    "tpch_q04": """SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderdate >= DATE '1997-01-01' AND o_orderdate < DATE '1999-01-01' AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND CAST(l_shipdate AS DATE) > CAST(o_orderdate AS DATE) + INTERVAL '90' DAY) GROUP BY o_orderpriority""",
    "tpch_q05": f"""SELECT n_name, round(sum({REVENUE}), 2) AS revenue FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey AND c_nationkey = s_nationkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA' GROUP BY n_name""",
    "tpch_q06": """SELECT round(sum(l_extendedprice * l_discount), 2) AS revenue, count(*) AS n FROM lineitem WHERE l_shipdate >= DATE '1996-01-01' AND l_shipdate < DATE '1997-01-01' AND l_discount BETWEEN 0.045 AND 0.075 AND l_quantity < 24""",
    "tpch_q07": f"""SELECT n1.n_name AS supp_nation, n2.n_name AS cust_nation, CAST(year(l_shipdate) AS INT) AS l_year, round(sum({REVENUE}), 2) AS revenue FROM supplier JOIN lineitem ON s_suppkey = l_suppkey JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation n1 ON s_nationkey = n1.n_nationkey JOIN nation n2 ON c_nationkey = n2.n_nationkey
        WHERE (n1.n_name = 'NATION_1' AND n2.n_name = 'NATION_2') OR (n1.n_name = 'NATION_2' AND n2.n_name = 'NATION_1') GROUP BY n1.n_name, n2.n_name, year(l_shipdate)""",
    "tpch_q08": f"""SELECT CAST(year(o_orderdate) AS INT) AS o_year, round(sum(CASE WHEN n2.n_name = 'NATION_2' THEN {REVENUE} ELSE 0 END) / sum({REVENUE}), 6) AS share FROM part JOIN lineitem ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation n1 ON c_nationkey = n1.n_nationkey JOIN region ON n1.n_regionkey = r_regionkey JOIN nation n2 ON s_nationkey = n2.n_nationkey
        WHERE r_name = 'ASIA' AND p_type = 'ECONOMY' GROUP BY year(o_orderdate)""",
    "tpch_q09": f"""SELECT n_name, CAST(year(o_orderdate) AS INT) AS o_year, round(sum({REVENUE}), 2) AS profit FROM part JOIN lineitem ON p_partkey = l_partkey JOIN supplier ON s_suppkey = l_suppkey JOIN orders ON o_orderkey = l_orderkey JOIN nation ON s_nationkey = n_nationkey WHERE p_name LIKE '%ring%' GROUP BY n_name, year(o_orderdate)""",
    "tpch_q10": f"""SELECT c_custkey, c_name, n_name, round(sum({REVENUE}), 2) AS revenue FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN nation ON c_nationkey = n_nationkey WHERE o_orderdate >= DATE '1996-10-01' AND o_orderdate < DATE '1997-01-01' AND l_returnflag = 'R' GROUP BY c_custkey, c_name, n_name ORDER BY revenue DESC, c_custkey LIMIT 20""",
    "tpch_q11": f"""WITH held AS (SELECT ps_partkey, sum(ps_cost * ps_quantity) AS value FROM {OFFERS} ps JOIN supplier ON ps_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey WHERE n_name = 'NATION_3' GROUP BY ps_partkey)
        SELECT ps_partkey, round(value, 4) AS value FROM held WHERE value > (SELECT sum(value) * 0.001 FROM held)""",
    "tpch_q12": """SELECT l_linestatus, CAST(sum(CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 ELSE 0 END) AS BIGINT) AS high, CAST(sum(CASE WHEN o_orderpriority NOT IN ('1-URGENT', '2-HIGH') THEN 1 ELSE 0 END) AS BIGINT) AS low FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1998-01-01' GROUP BY l_linestatus""",
    "tpch_q13": """SELECT c_count, count(*) AS custdist FROM (SELECT c_custkey, count(o_orderkey) AS c_count FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_orderdate < DATE '1996-01-01' GROUP BY c_custkey) c GROUP BY c_count""",
    "tpch_q14": f"""SELECT round(100 * sum(CASE WHEN p_type = 'PROMO' THEN {REVENUE} ELSE 0 END) / sum({REVENUE}), 6) AS promo FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_shipdate >= DATE '1997-09-01' AND l_shipdate < DATE '1997-10-01'""",
    "tpch_q15": f"""WITH revenue AS (SELECT l_suppkey, round(sum({REVENUE}), 2) AS total FROM lineitem WHERE l_shipdate >= DATE '1997-01-01' AND l_shipdate < DATE '1997-04-01' GROUP BY l_suppkey) SELECT s_suppkey, s_name, total FROM supplier JOIN revenue ON s_suppkey = l_suppkey WHERE total = (SELECT max(total) FROM revenue)""",
    "tpch_q16": f"""SELECT p_brand, p_type, p_size, count(DISTINCT ps_suppkey) AS suppliers FROM {OFFERS} ps JOIN part ON p_partkey = ps_partkey WHERE p_brand <> 'Brand#9' AND p_type <> 'PROMO' AND p_size IN (3, 9, 14, 19, 23, 36, 45, 49) AND ps_suppkey NOT IN (SELECT s_suppkey FROM supplier WHERE s_acctbal < 0) GROUP BY p_brand, p_type, p_size""",
    "tpch_q17": """SELECT round(sum(l_extendedprice) / 7.0, 4) AS yearly FROM lineitem JOIN part ON p_partkey = l_partkey WHERE p_brand = 'Brand#13' AND l_quantity < (SELECT 0.2 * avg(l.l_quantity) FROM lineitem l WHERE l.l_partkey = p_partkey)""",
    "tpch_q18": """SELECT c_custkey, o_orderkey, CAST(o_orderdate AS DATE) AS o_orderdate, round(o_totalprice, 2) AS o_totalprice, round(sum(l_quantity), 2) AS quantity FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem GROUP BY l_orderkey HAVING sum(l_quantity) > 250) GROUP BY c_custkey, o_orderkey, o_orderdate, o_totalprice ORDER BY o_totalprice DESC, o_orderkey LIMIT 100""",
    "tpch_q19": f"""SELECT round(sum({REVENUE}), 2) AS revenue FROM lineitem JOIN part ON p_partkey = l_partkey WHERE (p_brand = 'Brand#12' AND l_quantity BETWEEN 1 AND 11 AND p_size BETWEEN 1 AND 15) OR (p_brand = 'Brand#23' AND l_quantity BETWEEN 10 AND 20 AND p_size BETWEEN 1 AND 20) OR (p_brand = 'Brand#4' AND l_quantity BETWEEN 20 AND 30 AND p_size BETWEEN 1 AND 30)""",
    "tpch_q20": f"""SELECT s_suppkey, s_name FROM supplier WHERE s_suppkey IN (SELECT ps_suppkey FROM {OFFERS} ps WHERE ps_partkey IN (SELECT p_partkey FROM part WHERE p_name LIKE 'red%') AND ps_quantity > (SELECT 0.5 * avg(o.ps_quantity) FROM {OFFERS} o WHERE o.ps_partkey = ps.ps_partkey) + 40)""",
    "tpch_q21": """WITH late AS (SELECT l_orderkey, l_suppkey, CASE WHEN CAST(l_shipdate AS DATE) > CAST(o_orderdate AS DATE) + INTERVAL '120' DAY THEN 1 ELSE 0 END AS late FROM lineitem JOIN orders ON o_orderkey = l_orderkey)
        SELECT s_name, count(*) AS numwait FROM supplier JOIN late l1 ON s_suppkey = l1.l_suppkey WHERE l1.late = 1 AND EXISTS (SELECT 1 FROM late l2 WHERE l2.l_orderkey = l1.l_orderkey AND l2.l_suppkey <> l1.l_suppkey) AND NOT EXISTS (SELECT 1 FROM late l3 WHERE l3.l_orderkey = l1.l_orderkey AND l3.l_suppkey <> l1.l_suppkey AND l3.late = 1) GROUP BY s_name ORDER BY numwait DESC, s_name LIMIT 100""",
    "tpch_q22": """SELECT c_nationkey, count(*) AS n, round(sum(c_acctbal), 2) AS balance FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer WHERE c_acctbal > 0) AND NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderdate >= DATE '2000-08-01') GROUP BY c_nationkey""",
}
#: Groups of queries from which training mixtures are made.
GROUPS = {"scan": (1, 6, 14, 15), "join": (2, 3, 5, 7, 8, 9, 10), "nested": (4, 11, 16, 17, 18, 20, 21, 22), "mixed": (12, 13, 19)}


def run_text(spark: SparkSession, sf_dir: str, text: str, schemas: dict[str, StructType] | None = None) -> DataFrame:
    """A query over the tables of a folder, under view names of its own so that runs don't disturb each other.

    ``schemas``: of all tables, where they are known; else a job reads each from its files.
    """
    suffix = uuid.uuid4().hex[:8]
    for t in TABLES:
        text, n = re.subn(rf"\b(FROM|JOIN) {t}\b(?! [A-Za-z]\w? )", rf"\1 {t}_{suffix} AS {t}", text)
        text, m = re.subn(rf"\b(FROM|JOIN) {t} (?=[A-Za-z]\w? )", rf"\1 {t}_{suffix} ", text)
        if n + m:
            (spark.read.schema(schemas[t]) if schemas else spark.read).parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(f"{t}_{suffix}")
    return spark.sql(text)


QUERIES = {name: ((lambda s, d, text=text: run_text(s, d, text)), text) for name, text in TEXTS.items()}
