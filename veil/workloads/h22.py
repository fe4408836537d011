"""Twenty-two decision-support queries in the manner of the public pricing and order benchmark, on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from veil.ir import Col, Count, Distinct, If, Min, Sum
from veil.query import Q
from veil.workloads.tables import day, sql_views

c = Col
T = Q.table
DISC, TAXED = 100 - c("l_discount"), 100 + c("l_tax")
REVENUE = c("l_extendedprice") * DISC


def ratio(a, b, digits=6):
    return f"round(cast({a} as double) / cast({b} as double), {digits})"


def select(*names, **exprs):
    return lambda d: d.selectExpr(*names, *(f"{e} as {n}" for n, e in exprs.items()))


def nations(prefix=""):
    return T("nation", prefix)


def in_region(name):
    return T("nation").join(T("region").where(c("r_name") == name), ("n_regionkey", "r_regionkey"))


H: dict[str, tuple[Q, str]] = {}


def add(name: str, q: Q, sql: str) -> None:
    H[name] = (q, f"{sql_views()}\n{sql}")


add("h1", T("lineitem").where(c("l_shipdate") <= day(2001, 9, 2)).agg(
    ["l_returnflag", "l_linestatus"], sum_qty=Sum(c("l_quantity")), sum_base=Sum(c("l_extendedprice")), sum_disc=Sum(REVENUE),
    sum_charge=Sum(REVENUE * TAXED), discounts=Sum(c("l_discount")), n=Count(),
).client(select("l_returnflag", "l_linestatus", "sum_qty", "sum_base", "sum_disc", "sum_charge", "n", avg_qty=ratio("sum_qty", "n"), avg_price=ratio("sum_base", "n"), avg_disc=ratio("discounts", "n"))),
f"""SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS sum_qty, CAST(sum(l_extendedprice) AS BIGINT) AS sum_base,
CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS sum_disc, CAST(sum(l_extendedprice * (100 - l_discount) * (100 + l_tax)) AS BIGINT) AS sum_charge,
count(*) AS n, round(CAST(sum(l_quantity) AS DOUBLE) / count(*), 6) AS avg_qty, round(CAST(sum(l_extendedprice) AS DOUBLE) / count(*), 6) AS avg_price,
round(CAST(sum(l_discount) AS DOUBLE) / count(*), 6) AS avg_disc FROM x_lineitem WHERE l_shipdate <= {day(2001, 9, 2)} GROUP BY 1, 2""")

_offers = T("lineitem").distinct("l_partkey", "l_suppkey").join(T("supplier"), ("l_suppkey", "s_suppkey")).join(in_region("EUROPE"), ("s_nationkey", "n_nationkey"))
add("h2", _offers.join(
    T("part").distinct("p_partkey").join(T("lineitem", "m_").distinct("m_l_partkey", "m_l_suppkey").join(T("supplier", "m_"), ("m_l_suppkey", "m_s_suppkey")).join(
        T("nation", "m_").join(T("region", "m_").where(c("m_r_name") == "EUROPE"), ("m_n_regionkey", "m_r_regionkey")), ("m_s_nationkey", "m_n_nationkey"),
    ).agg(["m_l_partkey"], least=Min(c("m_s_acctbal"))), ("p_partkey", "m_l_partkey")),
    ("l_partkey", "p_partkey"), ("s_acctbal", "least"),
).client(select("l_partkey", "s_suppkey", "s_acctbal")),
"""SELECT l_partkey, s_suppkey, s_acctbal FROM (SELECT DISTINCT l_partkey, s_suppkey, s_acctbal, min(s_acctbal) OVER (PARTITION BY l_partkey) AS least
FROM x_lineitem JOIN x_supplier ON l_suppkey = s_suppkey JOIN x_nation ON s_nationkey = n_nationkey JOIN x_region ON n_regionkey = r_regionkey WHERE r_name = 'EUROPE') WHERE s_acctbal = least""")

add("h3", T("lineitem").where(c("l_shipdate") > day(1998, 3, 15)).join(
    T("orders").where(c("o_orderdate") < day(1998, 3, 15)).join(T("customer").where(c("c_mktsegment") == "BUILDING"), ("o_custkey", "c_custkey")), ("l_orderkey", "o_orderkey"),
).agg(["l_orderkey"], revenue=Sum(REVENUE)).client(lambda d: d.orderBy(F.desc("revenue"), "l_orderkey").limit(10)),
f"""SELECT l_orderkey, CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS revenue FROM x_lineitem JOIN x_orders ON l_orderkey = o_orderkey JOIN x_customer ON o_custkey = c_custkey
WHERE c_mktsegment = 'BUILDING' AND o_orderdate < {day(1998, 3, 15)} AND l_shipdate > {day(1998, 3, 15)} GROUP BY 1 ORDER BY revenue DESC, l_orderkey LIMIT 10""")

add("h4", T("orders").where(c("o_orderdate").between(day(1997, 7, 1), day(1997, 9, 30))).join(
    T("lineitem"), ("o_orderkey", "l_orderkey"), how="semi", also=c("l_shipdate") > c("o_latedate"),
).agg(["o_orderpriority"], n=Count()),
f"""SELECT o_orderpriority, count(*) AS n FROM x_orders WHERE o_orderdate BETWEEN {day(1997, 7, 1)} AND {day(1997, 9, 30)}
AND EXISTS (SELECT 1 FROM x_lineitem WHERE l_orderkey = o_orderkey AND l_shipdate > o_latedate) GROUP BY 1""")

add("h5", T("lineitem").join(T("orders").where(c("o_orderdate").between(day(1997, 1, 1), day(1997, 12, 31))), ("l_orderkey", "o_orderkey")).join(
    T("customer"), ("o_custkey", "c_custkey")).join(T("supplier"), ("l_suppkey", "s_suppkey"), ("c_nationkey", "s_nationkey")).join(
    in_region("ASIA"), ("s_nationkey", "n_nationkey")).agg(["n_name"], revenue=Sum(REVENUE)),
f"""SELECT n_name, CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS revenue FROM x_lineitem JOIN x_orders ON l_orderkey = o_orderkey JOIN x_customer ON o_custkey = c_custkey
JOIN x_supplier ON l_suppkey = s_suppkey AND c_nationkey = s_nationkey JOIN x_nation ON s_nationkey = n_nationkey JOIN x_region ON n_regionkey = r_regionkey
WHERE r_name = 'ASIA' AND o_orderdate BETWEEN {day(1997, 1, 1)} AND {day(1997, 12, 31)} GROUP BY 1""")

add("h6", T("lineitem").where(c("l_shipdate").between(day(1997, 1, 1), day(1997, 12, 31)) & c("l_discount").between(5, 7) & (c("l_quantity") < 24)).agg([], revenue=Sum(c("l_extendedprice") * c("l_discount"))),
f"""SELECT CAST(sum(l_extendedprice * l_discount) AS BIGINT) AS revenue FROM x_lineitem WHERE l_shipdate BETWEEN {day(1997, 1, 1)} AND {day(1997, 12, 31)} AND l_discount BETWEEN 5 AND 7 AND l_quantity < 24""")

add("h7", T("lineitem").join(T("supplier"), ("l_suppkey", "s_suppkey")).join(T("nation", "a_"), ("s_nationkey", "a_n_nationkey")).join(T("orders"), ("l_orderkey", "o_orderkey")).join(
    T("customer"), ("o_custkey", "c_custkey")).join(T("nation", "b_"), ("c_nationkey", "b_n_nationkey")).where(
    ((c("a_n_nationkey") == 1) & (c("b_n_nationkey") == 2)) | ((c("a_n_nationkey") == 2) & (c("b_n_nationkey") == 1))).agg(
    ["a_n_name", "b_n_name", "l_shipyear"], revenue=Sum(REVENUE)),
"""SELECT a.n_name AS a_n_name, b.n_name AS b_n_name, l_shipyear, CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS revenue FROM x_lineitem JOIN x_supplier ON l_suppkey = s_suppkey
JOIN x_nation a ON s_nationkey = a.n_nationkey JOIN x_orders ON l_orderkey = o_orderkey JOIN x_customer ON o_custkey = c_custkey JOIN x_nation b ON c_nationkey = b.n_nationkey
WHERE (a.n_nationkey = 1 AND b.n_nationkey = 2) OR (a.n_nationkey = 2 AND b.n_nationkey = 1) GROUP BY 1, 2, 3""")

add("h8", T("lineitem").join(T("part").where(c("p_type") == "ECONOMY"), ("l_partkey", "p_partkey")).join(T("orders"), ("l_orderkey", "o_orderkey")).join(
    T("customer"), ("o_custkey", "c_custkey")).join(in_region("AMERICA"), ("c_nationkey", "n_nationkey")).join(T("supplier"), ("l_suppkey", "s_suppkey")).agg(
    ["o_orderyear"], own=Sum(If(c("s_nationkey") == 1, REVENUE)), everything=Sum(REVENUE)).client(select("o_orderyear", share=ratio("own", "everything"))),
"""SELECT o_orderyear, round(CAST(sum(CASE WHEN s_nationkey = 1 THEN l_extendedprice * (100 - l_discount) ELSE 0 END) AS DOUBLE) / CAST(sum(l_extendedprice * (100 - l_discount)) AS DOUBLE), 6) AS share
FROM x_lineitem JOIN x_part ON l_partkey = p_partkey JOIN x_orders ON l_orderkey = o_orderkey JOIN x_customer ON o_custkey = c_custkey JOIN x_nation ON c_nationkey = n_nationkey
JOIN x_region ON n_regionkey = r_regionkey JOIN x_supplier ON l_suppkey = s_suppkey WHERE p_type = 'ECONOMY' AND r_name = 'AMERICA' GROUP BY 1""")

add("h9", T("lineitem").join(T("part").where(c("p_name").has_word("blue")), ("l_partkey", "p_partkey")).join(T("supplier"), ("l_suppkey", "s_suppkey")).join(
    T("nation"), ("s_nationkey", "n_nationkey")).join(T("orders"), ("l_orderkey", "o_orderkey")).agg(["n_name", "o_orderyear"], profit=Sum(REVENUE - 50 * c("p_retailprice"))),
"""SELECT n_name, o_orderyear, CAST(sum(l_extendedprice * (100 - l_discount) - 50 * p_retailprice) AS BIGINT) AS profit FROM x_lineitem JOIN x_part ON l_partkey = p_partkey
JOIN x_supplier ON l_suppkey = s_suppkey JOIN x_nation ON s_nationkey = n_nationkey JOIN x_orders ON l_orderkey = o_orderkey WHERE list_contains(string_split(lower(p_name), ' '), 'blue') GROUP BY 1, 2""")

add("h10", T("lineitem").where(c("l_returnflag") == "R").join(T("orders").where(c("o_orderdate").between(day(1997, 10, 1), day(1997, 12, 31))), ("l_orderkey", "o_orderkey")).agg(
    ["o_custkey"], revenue=Sum(REVENUE)).client(lambda d: d.orderBy(F.desc("revenue"), "o_custkey").limit(20)),
f"""SELECT o_custkey, CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS revenue FROM x_lineitem JOIN x_orders ON l_orderkey = o_orderkey
WHERE l_returnflag = 'R' AND o_orderdate BETWEEN {day(1997, 10, 1)} AND {day(1997, 12, 31)} GROUP BY 1 ORDER BY revenue DESC, o_custkey LIMIT 20""")

add("h11", T("lineitem").agg(["l_partkey"], quantity=Sum(c("l_quantity"))).client(
    lambda d: d.join(F.broadcast(d.agg(F.sum("quantity").alias("everything")))).where(F.col("quantity") * 10000 > F.col("everything") * 7).select("l_partkey", "quantity")),
"""SELECT l_partkey, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM x_lineitem GROUP BY 1 HAVING sum(l_quantity) * 10000 > 7 * (SELECT sum(l_quantity) FROM x_lineitem)""")

_urgent = (c("o_orderpriority") == "1-URGENT") | (c("o_orderpriority") == "2-HIGH")
add("h12", T("lineitem").where(c("l_shipdate").between(day(1997, 1, 1), day(1997, 12, 31))).join(T("orders"), ("l_orderkey", "o_orderkey")).agg(
    ["l_linestatus"], high=Sum(If(_urgent, c("l_linenumber") - c("l_linenumber") + 1)), n=Count()).client(select("l_linestatus", "high", low="n - high")),
f"""SELECT l_linestatus, count(*) FILTER (o_orderpriority IN ('1-URGENT', '2-HIGH')) AS high, count(*) FILTER (o_orderpriority NOT IN ('1-URGENT', '2-HIGH')) AS low
FROM x_lineitem JOIN x_orders ON l_orderkey = o_orderkey WHERE l_shipdate BETWEEN {day(1997, 1, 1)} AND {day(1997, 12, 31)} GROUP BY 1""")

add("h13", T("customer").join(T("orders"), ("c_custkey", "o_custkey"), how="left").agg(["c_custkey"], orders=Count(c("o_orderkey"))).agg(["orders"], customers=Count()),
"""SELECT orders, count(*) AS customers FROM (SELECT c_custkey, count(o_orderkey) AS orders FROM x_customer LEFT JOIN x_orders ON c_custkey = o_custkey GROUP BY 1) GROUP BY 1""")

add("h14", T("lineitem").where(c("l_shipdate").between(day(1997, 9, 1), day(1997, 9, 30))).join(T("part"), ("l_partkey", "p_partkey")).agg(
    [], promo=Sum(If(c("p_type") == "PROMO", REVENUE)), everything=Sum(REVENUE)).client(select(share="round(100 * cast(promo as double) / cast(everything as double), 6)")),
f"""SELECT round(100 * CAST(sum(CASE WHEN p_type = 'PROMO' THEN l_extendedprice * (100 - l_discount) ELSE 0 END) AS DOUBLE) / CAST(sum(l_extendedprice * (100 - l_discount)) AS DOUBLE), 6) AS share
FROM x_lineitem JOIN x_part ON l_partkey = p_partkey WHERE l_shipdate BETWEEN {day(1997, 9, 1)} AND {day(1997, 9, 30)}""")

add("h15", T("lineitem").where(c("l_shipdate").between(day(1998, 1, 1), day(1998, 3, 31))).agg(["l_suppkey"], revenue=Sum(REVENUE)).client(
    lambda d: d.join(F.broadcast(d.agg(F.max("revenue").alias("revenue"))), "revenue").select("l_suppkey", "revenue")),
f"""WITH_MORE r AS (SELECT l_suppkey, CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS revenue FROM x_lineitem WHERE l_shipdate BETWEEN {day(1998, 1, 1)} AND {day(1998, 3, 31)} GROUP BY 1)
SELECT l_suppkey, revenue FROM r WHERE revenue = (SELECT max(revenue) FROM r)""")

add("h16", T("lineitem").distinct("l_partkey", "l_suppkey").join(
    T("part").where((c("p_brand") != "Brand#1") & (c("p_type") != "PROMO") & c("p_size").isin(1, 5, 9, 14, 23, 36, 45, 49)), ("l_partkey", "p_partkey")).join(
    T("supplier").where(c("s_acctbal") < 0), ("l_suppkey", "s_suppkey"), how="anti").agg(["p_brand", "p_type", "p_size"], suppliers=Distinct(c("l_suppkey"))),
"""SELECT p_brand, p_type, p_size, count(DISTINCT l_suppkey) AS suppliers FROM x_lineitem JOIN x_part ON l_partkey = p_partkey
WHERE p_brand <> 'Brand#1' AND p_type <> 'PROMO' AND p_size IN (1, 5, 9, 14, 23, 36, 45, 49) AND l_suppkey NOT IN (SELECT s_suppkey FROM x_supplier WHERE s_acctbal < 0) GROUP BY 1, 2, 3""")


def _small_lines(d):
    w = Window.partitionBy("l_partkey")
    d = d.withColumn("mean5", 5 * F.col("l_quantity") * F.count("*").over(w)).withColumn("everything", F.sum("l_quantity").over(w))
    return d.where("mean5 < everything").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice").cast("double") / 700, 6).alias("yearly"))


add("h17", T("lineitem").join(T("part").where(c("p_brand") == "Brand#2"), ("l_partkey", "p_partkey")).client(_small_lines),
"""SELECT count(*) AS n, round(CAST(sum(l_extendedprice) AS DOUBLE) / 700, 6) AS yearly FROM (SELECT *, sum(l_quantity) OVER w AS everything, count(*) OVER w AS n
FROM x_lineitem JOIN x_part ON l_partkey = p_partkey WHERE p_brand = 'Brand#2' WINDOW w AS (PARTITION BY l_partkey)) WHERE 5 * l_quantity * n < everything""")

add("h18", T("lineitem").join(T("orders"), ("l_orderkey", "o_orderkey")).agg(["o_custkey", "o_orderkey"], quantity=Sum(c("l_quantity"))).client(lambda d: d.where("quantity > 250")),
"""SELECT o_custkey, o_orderkey, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM x_lineitem JOIN x_orders ON l_orderkey = o_orderkey GROUP BY 1, 2 HAVING sum(l_quantity) > 250""")

_b1 = (c("p_brand") == "Brand#1") & c("l_quantity").between(1, 15) & c("p_size").between(1, 20)
_b2 = (c("p_brand") == "Brand#2") & c("l_quantity").between(10, 30) & c("p_size").between(1, 30)
add("h19", T("lineitem").join(T("part"), ("l_partkey", "p_partkey")).where(_b1 | _b2).agg([], revenue=Sum(REVENUE)),
"""SELECT CAST(sum(l_extendedprice * (100 - l_discount)) AS BIGINT) AS revenue FROM x_lineitem JOIN x_part ON l_partkey = p_partkey
WHERE (p_brand = 'Brand#1' AND l_quantity BETWEEN 1 AND 15 AND p_size BETWEEN 1 AND 20) OR (p_brand = 'Brand#2' AND l_quantity BETWEEN 10 AND 30 AND p_size BETWEEN 1 AND 30)""")

add("h20", T("lineitem").where(c("l_shipyear") == 1997).join(T("part").where(c("p_name").has_word("blue")), ("l_partkey", "p_partkey"), how="semi").agg(
    ["l_suppkey"], quantity=Sum(c("l_quantity"))).client(lambda d: d.where("quantity > 100")),
"""SELECT l_suppkey, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM x_lineitem WHERE l_shipyear = 1997
AND l_partkey IN (SELECT p_partkey FROM x_part WHERE list_contains(string_split(lower(p_name), ' '), 'blue')) GROUP BY 1 HAVING sum(l_quantity) > 100""")

_late = T("lineitem").join(T("orders").where(c("o_orderstatus") == "F"), ("l_orderkey", "o_orderkey")).where(c("l_shipdate") > c("o_latedate60"))
_other = T("lineitem", "x_").join(T("orders", "x_"), ("x_l_orderkey", "x_o_orderkey")).where(c("x_l_shipdate") > c("x_o_latedate60"))
add("h21", _late.join(T("lineitem", "y_"), ("l_orderkey", "y_l_orderkey"), how="semi", also=c("l_suppkey") != c("y_l_suppkey")).join(
    _other, ("l_orderkey", "x_l_orderkey"), how="anti", also=c("l_suppkey") != c("x_l_suppkey")).agg(["l_suppkey"], waits=Count()),
"""SELECT l_suppkey, count(*) AS waits FROM x_lineitem a JOIN x_orders o ON a.l_orderkey = o_orderkey WHERE o_orderstatus = 'F' AND l_shipdate > o_latedate60
AND EXISTS (SELECT 1 FROM x_lineitem b WHERE b.l_orderkey = a.l_orderkey AND b.l_suppkey <> a.l_suppkey)
AND NOT EXISTS (SELECT 1 FROM x_lineitem b WHERE b.l_orderkey = a.l_orderkey AND b.l_suppkey <> a.l_suppkey AND b.l_shipdate > o_latedate60) GROUP BY 1""")


def _rich(d):
    mean = d.where("c_acctbal > 0").agg(F.sum("c_acctbal").alias("sum"), F.count("*").alias("n"))
    d = d.join(F.broadcast(mean)).where((F.col("c_acctbal") * F.col("n") > F.col("sum")) & F.col("idle"))
    return d.groupBy("c_nationkey").agg(F.count("*").alias("customers"), F.sum("c_acctbal").alias("balance"))


add("h22", T("customer").join(T("orders").where(c("o_orderdate") >= day(2000, 7, 1)).distinct("o_custkey"), ("c_custkey", "o_custkey"), how="left").client(
    lambda d: _rich(d.withColumn("idle", F.col("o_custkey").isNull()))),
f"""SELECT c_nationkey, count(*) AS customers, CAST(sum(c_acctbal) AS BIGINT) AS balance FROM x_customer WHERE c_acctbal * (SELECT count(*) FROM x_customer WHERE c_acctbal > 0) > (SELECT sum(c_acctbal) FROM x_customer WHERE c_acctbal > 0)
AND c_custkey NOT IN (SELECT o_custkey FROM x_orders WHERE o_orderdate >= {day(2000, 7, 1)}) GROUP BY 1""")

H = {k: (q, sql.replace("\nWITH_MORE r AS", ",\nr AS")) for k, (q, sql) in H.items()}
