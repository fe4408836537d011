"""Nineteen star queries over sales (lineitem) and its dimensions. The sales price is the public column here, as in the published
set-up; quantities, order totals and balances are masked."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from veil.ir import Col as c
from veil.ir import Count, Distinct, Max, Min, Sum
from veil.query import Q
from veil.workloads.h22 import in_region, ratio, select
from veil.workloads.tables import sql_views

T = Q.table
D: dict[str, tuple[Q, str]] = {}
SALES = T("lineitem")
DATED = SALES.join(T("orders"), ("l_orderkey", "o_orderkey"))
PARTS = SALES.join(T("part"), ("l_partkey", "p_partkey"))
SOLD = SALES.join(T("supplier"), ("l_suppkey", "s_suppkey")).join(T("nation"), ("s_nationkey", "n_nationkey"))
J_ORDERS = "x_lineitem JOIN x_orders ON l_orderkey = o_orderkey"
J_PART = "x_lineitem JOIN x_part ON l_partkey = p_partkey"
J_NATION = "x_lineitem JOIN x_supplier ON l_suppkey = s_suppkey JOIN x_nation ON s_nationkey = n_nationkey"
QTY, VALUE = Sum(c("l_quantity")), Sum(c("l_pricequantity"))
S_QTY, S_VALUE = "CAST(sum(l_quantity) AS BIGINT) AS quantity", "CAST(sum(l_pricequantity) AS BIGINT) AS value"


def add(name, q, sql):
    D[name] = (q, f"{sql_views()}\n{sql}")


add("d1", PARTS.where(c("p_brand") == "Brand#3").agg(["p_brand", "l_shipyear"], value=VALUE), f"SELECT p_brand, l_shipyear, {S_VALUE} FROM {J_PART} WHERE p_brand = 'Brand#3' GROUP BY 1, 2")
add("d2", PARTS.agg(["p_brand", "l_shipmonth"], quantity=QTY), f"SELECT p_brand, l_shipmonth, {S_QTY} FROM {J_PART} GROUP BY 1, 2")
add("d3", PARTS.join(T("supplier"), ("l_suppkey", "s_suppkey")).join(T("nation"), ("s_nationkey", "n_nationkey")).agg(["p_brand", "n_name"], value=VALUE),
    f"SELECT p_brand, n_name, {S_VALUE} FROM {J_PART} JOIN x_supplier ON l_suppkey = s_suppkey JOIN x_nation ON s_nationkey = n_nationkey GROUP BY 1, 2")
add("d4", PARTS.agg(["p_type", "l_shipmonth"], quantity=QTY, n=Count()).client(lambda d: d.groupBy("p_type", F.expr("l_shipmonth div 100 * 10 + (l_shipmonth % 100 + 2) div 3").alias("quarter")).agg(F.sum("quantity").alias("quantity"), F.sum("n").alias("n"))),
    f"SELECT p_type, l_shipmonth // 100 * 10 + (l_shipmonth % 100 + 2) // 3 AS quarter, {S_QTY}, count(*) AS n FROM {J_PART} GROUP BY 1, 2")
add("d5", DATED.join(T("customer"), ("o_custkey", "c_custkey")).agg(["c_mktsegment", "o_ordermonth"], value=VALUE),
    f"SELECT c_mktsegment, o_ordermonth, {S_VALUE} FROM {J_ORDERS} JOIN x_customer ON o_custkey = c_custkey GROUP BY 1, 2")
add("d6", SOLD.agg(["n_name"], quantity=QTY, value=VALUE, n=Count()).client(select("n_name", mean_quantity=ratio("quantity", "n"), mean_value=ratio("value", "n"))),
    f"SELECT n_name, round(CAST(sum(l_quantity) AS DOUBLE) / count(*), 6) AS mean_quantity, round(CAST(sum(l_pricequantity) AS DOUBLE) / count(*), 6) AS mean_value FROM {J_NATION} GROUP BY 1")
add("d7", DATED.agg(["o_custkey", "o_orderkey"], n=Count()).where(c("n").between(8, 13)), f"SELECT o_custkey, o_orderkey, count(*) AS n FROM {J_ORDERS} GROUP BY 1, 2 HAVING count(*) BETWEEN 8 AND 13")
add("d8", T("orders").agg(["o_custkey"], n=Count()).agg(["n"], customers=Count()), "SELECT n, count(*) AS customers FROM (SELECT o_custkey, count(*) AS n FROM x_orders GROUP BY 1) GROUP BY 1")
add("d9", SALES.join(T("supplier"), ("l_suppkey", "s_suppkey")).join(in_region("ASIA"), ("s_nationkey", "n_nationkey")).agg(["l_partkey"], value=VALUE).client(lambda d: d.orderBy(F.desc("value"), "l_partkey").limit(100)),
    f"SELECT l_partkey, {S_VALUE} FROM {J_NATION} JOIN x_region ON n_regionkey = r_regionkey WHERE r_name = 'ASIA' GROUP BY 1 ORDER BY value DESC, l_partkey LIMIT 100")
_share = lambda d: d.withColumn("t", F.sum("value").over(Window.partitionBy("p_type"))).select("p_type", "p_brand", F.round(F.col("value").cast("double") / F.col("t").cast("double"), 6).alias("share"))
add("d10", PARTS.agg(["p_type", "p_brand"], value=VALUE).client(_share),
    f"SELECT p_type, p_brand, round(CAST(value AS DOUBLE) / CAST(sum(value) OVER (PARTITION BY p_type) AS DOUBLE), 6) AS share FROM (SELECT p_type, p_brand, {S_VALUE} FROM {J_PART} GROUP BY 1, 2)")
_monthly = lambda d: d.withColumn("t", F.sum("quantity").over(Window.partitionBy("p_brand"))).withColumn("k", F.count("*").over(Window.partitionBy("p_brand"))).select("p_brand", "l_shipmonth", F.round((F.col("quantity") * F.col("k")).cast("double") / F.col("t").cast("double"), 6).alias("to_mean"))
add("d11", PARTS.agg(["p_brand", "l_shipmonth"], quantity=QTY).client(_monthly),
    f"SELECT p_brand, l_shipmonth, round(CAST(quantity * count(*) OVER w AS DOUBLE) / CAST(sum(quantity) OVER w AS DOUBLE), 6) AS to_mean FROM (SELECT p_brand, l_shipmonth, {S_QTY} FROM {J_PART} GROUP BY 1, 2) WINDOW w AS (PARTITION BY p_brand)")
add("d12", SALES.agg(["l_shipweekday"], quantity=QTY, value=VALUE), f"SELECT l_shipweekday, {S_QTY}, {S_VALUE} FROM x_lineitem GROUP BY 1")
_weeks = lambda d: d.alias("a").join(d.alias("b"), F.expr("b.l_shipweek = a.l_shipweek + 52")).selectExpr("a.l_shipweek as l_shipweek", "round(cast(b.quantity as double) / cast(a.quantity as double), 6) as growth")
add("d13", SALES.agg(["l_shipweek"], quantity=QTY).client(_weeks),
    f"SELECT a.l_shipweek, round(CAST(b.quantity AS DOUBLE) / CAST(a.quantity AS DOUBLE), 6) AS growth FROM (SELECT l_shipweek, {S_QTY} FROM x_lineitem GROUP BY 1) a JOIN (SELECT l_shipweek, {S_QTY} FROM x_lineitem GROUP BY 1) b ON b.l_shipweek = a.l_shipweek + 52")
_low = lambda d: d.join(F.broadcast(d.agg(F.sum("value").alias("t"), F.count("*").alias("k")))).where("value * k * 10 < t * 9").select("l_suppkey", "value")
add("d14", SALES.agg(["l_suppkey"], value=VALUE).client(_low), f"SELECT l_suppkey, value FROM (SELECT l_suppkey, {S_VALUE} FROM x_lineitem GROUP BY 1) QUALIFY value * count(*) OVER () * 10 < sum(value) OVER () * 9")
add("d15", PARTS.agg(["p_brand", "l_shipyear"], quantity=QTY).client(lambda d: d.groupBy("p_brand").agg(F.min("quantity").alias("least"), F.max("quantity").alias("most"))),
    f"SELECT p_brand, min(quantity) AS least, max(quantity) AS most FROM (SELECT p_brand, l_shipyear, {S_QTY} FROM {J_PART} GROUP BY 1, 2) GROUP BY 1")
add("d16", SOLD.join(T("region"), ("n_regionkey", "r_regionkey")).rollup(["r_name", "n_name"], quantity=QTY), f"SELECT r_name, n_name, {S_QTY} FROM {J_NATION} JOIN x_region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
add("d17", SALES.cube(["l_returnflag", "l_linestatus"], quantity=QTY, value=VALUE), f"SELECT l_returnflag, l_linestatus, {S_QTY}, {S_VALUE} FROM x_lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
add("d18", PARTS.join(T("orders"), ("l_orderkey", "o_orderkey")).agg(["p_brand"], customers=Distinct(c("o_custkey")), first=Min(c("o_orderdate")), last=Max(c("o_orderdate"))),
    f"SELECT p_brand, count(DISTINCT o_custkey) AS customers, min(o_orderdate) AS first, max(o_orderdate) AS last FROM {J_PART} JOIN x_orders ON l_orderkey = o_orderkey GROUP BY 1")
add("d19", DATED.where(c("o_orderyear") == 1999).join(T("customer"), ("o_custkey", "c_custkey")).join(T("supplier"), ("l_suppkey", "s_suppkey")).where(c("c_nationkey") != c("s_nationkey")).agg(["c_mktsegment"], quantity=QTY, n=Count()),
    f"SELECT c_mktsegment, {S_QTY}, count(*) AS n FROM {J_ORDERS} JOIN x_customer ON o_custkey = c_custkey JOIN x_supplier ON l_suppkey = s_suppkey WHERE o_orderyear = 1999 AND c_nationkey <> s_nationkey GROUP BY 1")
