"""The given tables as exact logical views (money in cents, rates in percent, dates in days), how each column is encrypted, and
the same views in SQL."""

from __future__ import annotations

import datetime
import re
import tempfile
import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from veil.compact import Features
from veil.query import Engine
from veil.vault import EncryptedTable, Spec, Vault


def day(y: int, m: int, d: int) -> int:
    """Days since 1990-01-01."""
    return (datetime.date(y, m, d) - datetime.date(1990, 1, 1)).days


def _money(c: str) -> str:
    return f"cast(round({c} * 100) as bigint)"


def _days(c: str) -> str:
    return f"datediff(cast({c} as date), date '1990-01-01')"


#: logical columns by table, in Spark SQL; DAYS(c) marks what DuckDB writes otherwise
VIEWS: dict[str, dict[str, str]] = {
    "lineitem": {
        "l_orderkey": "l_orderkey", "l_partkey": "l_partkey", "l_suppkey": "l_suppkey", "l_linenumber": "l_linenumber",
        "l_quantity": "cast(l_quantity as bigint)", "l_extendedprice": _money("l_extendedprice"), "l_discount": "cast(round(l_discount * 100) as bigint)",
        "l_tax": "cast(round(l_tax * 100) as bigint)", "l_pricequantity": "cast(round(l_extendedprice * 100) as bigint) * cast(l_quantity as bigint)",
        "l_returnflag": "l_returnflag", "l_linestatus": "l_linestatus", "l_shipdate": "DAYS(l_shipdate)",
        "l_shipyear": "cast(year(l_shipdate) as bigint)", "l_shipmonth": "cast(year(l_shipdate) * 100 + month(l_shipdate) as bigint)",
        "l_shipweekday": "DAYS(l_shipdate) % 7", "l_shipweek": "cast(floor(DAYS(l_shipdate) / 7) as bigint)",
    },
    "orders": {
        "o_orderkey": "o_orderkey", "o_custkey": "o_custkey", "o_orderstatus": "o_orderstatus", "o_totalprice": _money("o_totalprice"),
        "o_orderdate": "DAYS(o_orderdate)", "o_latedate": "DAYS(o_orderdate) + 90", "o_latedate60": "DAYS(o_orderdate) + 60",
        "o_orderyear": "cast(year(o_orderdate) as bigint)", "o_ordermonth": "cast(year(o_orderdate) * 100 + month(o_orderdate) as bigint)",
        "o_orderpriority": "o_orderpriority",
    },
    "customer": {"c_custkey": "c_custkey", "c_name": "c_name", "c_nationkey": "cast(c_nationkey as bigint)", "c_acctbal": _money("c_acctbal"), "c_mktsegment": "c_mktsegment"},
    "supplier": {"s_suppkey": "s_suppkey", "s_name": "s_name", "s_nationkey": "cast(s_nationkey as bigint)", "s_acctbal": _money("s_acctbal")},
    "part": {"p_partkey": "p_partkey", "p_name": "p_name", "p_brand": "p_brand", "p_type": "p_type", "p_size": "cast(p_size as bigint)", "p_retailprice": _money("p_retailprice")},
    "nation": {"n_nationkey": "cast(n_nationkey as bigint)", "n_name": "n_name", "n_regionkey": "cast(n_regionkey as bigint)"},
    "region": {"r_regionkey": "cast(r_regionkey as bigint)", "r_name": "r_name"},
    "events": {
        "e_id": "event_id", "e_user": "user_id", "e_type": "event_type", "e_value": _money("value"), "e_hour": "cast(hour(ts) as bigint)",
        "e_day": "DAYS(ts)", "e_growth": "cast(100 + event_id % 7 as bigint)",
    },
    "documents": {"d_id": "doc_id", "d_text": "text", "d_lang": "lang"},
    "labels": {"b_id": "doc_id", "b_quality": "cast(quality as bigint)", "b_toxic": "cast(toxic as bigint)"},
    "conversations": {"v_id": "conv_id", "v_role": "role", "v_text": "text"},
}

S, D = Spec, "det"


def _det(domain: str, kind: str = "bigint") -> Spec:
    return Spec(("det",), domain, kind=kind)


def _day() -> Spec:
    return Spec(("ord",), "day", 14)


PUBLIC, SUM = Spec(("public",)), Spec(("sum",))
SPECS: dict[str, dict[str, Spec]] = {
    "lineitem": {
        "l_orderkey": _det("order"), "l_partkey": _det("part"), "l_suppkey": _det("supplier"), "l_linenumber": PUBLIC,
        "l_quantity": Spec(("sum", "prod", "ord"), "quantity", 6), "l_extendedprice": Spec(("sum", "prod")), "l_discount": PUBLIC, "l_tax": PUBLIC, "l_pricequantity": SUM,
        "l_returnflag": _det("flag", "string"), "l_linestatus": _det("status", "string"), "l_shipdate": _day(), "l_shipyear": _det("year"),
        "l_shipmonth": _det("month"), "l_shipweekday": _det("weekday"), "l_shipweek": _det("week"),
    },
    "orders": {
        "o_orderkey": _det("order"), "o_custkey": _det("customer"), "o_orderstatus": _det("orderstatus", "string"), "o_totalprice": SUM, "o_orderdate": _day(),
        "o_latedate": _day(), "o_latedate60": _day(), "o_orderyear": _det("year"), "o_ordermonth": _det("month"), "o_orderpriority": _det("priority", "string"),
    },
    "customer": {
        "c_custkey": _det("customer"), "c_name": _det("cname", "string"), "c_nationkey": _det("nation"), "c_acctbal": Spec(("sum", "ord"), "balance", 21, 100_000),
        "c_mktsegment": _det("segment", "string"),
    },
    "supplier": {"s_suppkey": _det("supplier"), "s_name": _det("sname", "string"), "s_nationkey": _det("nation"), "s_acctbal": Spec(("sum", "ord"), "balance", 21, 100_000)},
    "part": {
        "p_partkey": _det("part"), "p_name": Spec(("search", "det"), "pname", kind="string"), "p_brand": _det("brand", "string"), "p_type": _det("ptype", "string"),
        "p_size": PUBLIC, "p_retailprice": Spec(("sum", "prod")),
    },
    "nation": {"n_nationkey": _det("nation"), "n_name": _det("nname", "string"), "n_regionkey": _det("region")},
    "region": {"r_regionkey": _det("region"), "r_name": _det("rname", "string")},
    "events": {
        "e_id": PUBLIC, "e_user": _det("user"), "e_type": _det("etype", "string"), "e_value": Spec(("sum",)), "e_hour": _det("hour"), "e_day": _day(),
        "e_growth": Spec(("prod",)),
    },
    "documents": {"d_id": _det("doc"), "d_text": Spec(("search",), "text"), "d_lang": _det("lang", "string")},
    "labels": {"b_id": _det("doc"), "b_quality": SUM, "b_toxic": SUM},
    "conversations": {"v_id": _det("conv"), "v_role": _det("role", "string"), "v_text": Spec(("search",), "text")},
}

#: rows that reports take together lie together
CLUSTER = {"lineitem": ("l_returnflag", "l_linestatus", "l_shipdate"), "orders": ("o_orderdate",), "events": ("e_type", "e_hour")}
#: money columns that the asymmetric system needs
MONEY = {"lineitem": ("l_quantity", "l_extendedprice", "l_pricequantity"), "orders": ("o_totalprice",), "customer": ("c_acctbal",), "supplier": ("s_acctbal",), "part": ("p_retailprice",), "events": ("e_value",)}


def asymmetric(specs: dict[str, Spec]) -> dict[str, Spec]:
    """AsymSplit's: Paillier in place of every sum's scheme, ElGamal in place of every product's."""
    other = {"sum": "paillier", "prod": "elgamal"}
    return {c: replace(x, schemes=tuple(other.get(s, s) for s in x.schemes)) for c, x in specs.items()}


def logical(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    raw = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return raw.select(*(F.expr(re.sub(r"DAYS\((\w+)\)", lambda m: _days(m[1]), e)).alias(c) for c, e in VIEWS[name].items()))


def sql_views() -> str:
    """The same in DuckDB, as common table expressions named x_<table>."""
    def one(e: str) -> str:
        e = re.sub(r"DAYS\((\w+)\)", r"date_diff('day', DATE '1990-01-01', CAST(\1 AS DATE))", e)
        return e.replace("/ 7)", "/ 7.0)")

    return "WITH " + ",\n".join(f"x_{t} AS (SELECT {', '.join(f'{one(e)} AS {c}' for c, e in cols.items())} FROM {t})" for t, cols in VIEWS.items())


class Tables(dict):
    """Encrypted tables, set up when they are first asked for."""

    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, name: str) -> EncryptedTable:
        self.make(name)
        return self[name]


def scratch_root(spark: SparkSession) -> str:
    given = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("veil.scratch", None)
    if not given:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        given = tempfile.mkdtemp(prefix="veil-")
        spark.conf.set("veil.scratch", given)
    return f"{given.rstrip('/')}/veil-engine/{uuid.uuid4().hex}"


_SYSTEMS: dict[tuple, Engine] = {}


def system(spark: SparkSession, sf_dir: str, scheme: str = "sym", features: Features | None = None, paillier_bits: int = 512) -> Engine:
    """An engine over a directory of tables; set-up is done once for each session and directory."""
    asym = scheme != "sym"
    at = (spark.sparkContext.applicationId, sf_dir, asym, paillier_bits if asym else 0)
    if at not in _SYSTEMS:
        root = scratch_root(spark)
        vault = Vault(paillier_bits=paillier_bits)
        specs = {t: dict(c) for t, c in SPECS.items()}
        if asym:
            for t, cols in MONEY.items():
                for c in cols:
                    old = specs[t][c]
                    specs[t][c] = Spec((*old.schemes, "paillier"), old.domain, old.bits, old.offset, old.kind)
            old = specs["events"]["e_growth"]
            specs["events"]["e_growth"] = Spec((*old.schemes, "elgamal"), old.domain, old.bits, old.offset, old.kind)
        vault.tables = Tables(lambda name: vault.encrypt_table(logical(spark, sf_dir, name), name, specs[name], f"{root}/{name}", CLUSTER.get(name, ()), f"{root}-trusted/{name}"))

        def keep(df: DataFrame, tag: str) -> DataFrame:
            path = f"{root}/crossing/{tag}-{uuid.uuid4().hex}"
            df.write.parquet(path)
            return df.sparkSession.read.schema(df.schema).parquet(path)

        _SYSTEMS[at] = Engine(spark, vault, lambda name: logical(spark, sf_dir, name), keep)
    return _SYSTEMS[at].with_(scheme=scheme, features=features or Features())
