"""Both schemes, set-up, the split planner and the workloads against DuckDB on the smallest tables."""

import pytest
from pyspark.errors import PySparkException
from pyspark.sql import functions as F

from tests.conftest import SF
from veil import agg, ids, keys, maskprod, masksum, properties, vault
from veil.compact import Features
from veil.ir import Col as c
from veil.ir import Count, Sum
from veil.query import Q
from veil.workloads import d19, extras, h22, registry
from veil.workloads.tables import system

KEY = extras.KEY


@pytest.fixture(scope="module")
def engine(spark):
    return system(spark, SF)


@pytest.mark.parametrize("name", ["h1", "h4", "h6", "h13", "h16", "h17", "h22"])
def test_reports(engine, same, name):
    q, sql = h22.H[name]
    same(engine.run(q), sql)
    same(engine.plain(q), sql)


@pytest.mark.parametrize("name", ["d6", "d16", "d17", "d18"])
def test_star(engine, same, name):
    q, sql = d19.D[name]
    same(engine.run(q), sql)


@pytest.mark.parametrize("name", sorted(extras.SQL))
def test_operators(spark, same, name):
    same(extras.QUERIES[name](spark, SF), extras.SQL[name])


@pytest.mark.parametrize("name", sorted(registry.ABLATION))
def test_ablation(spark, same, name):
    same(registry.queries()[name](spark, SF), registry.oracle_sql()[name])


def test_asymmetric_system(spark, same):
    for name in ("asym_split_h6", "switch_split_h6"):
        same(registry.queries()[name](spark, SF), registry.oracle_sql()[name])


def test_split_is_recorded(engine, same):
    before = len(engine.splits)
    q = Q.table("customer").where(c("c_acctbal") * 2 > 100_000).agg(["c_mktsegment"], n=Count())
    same(engine.run(q), "SELECT c_mktsegment, count(*) AS n FROM customer WHERE round(c_acctbal * 100) * 2 > 100000 GROUP BY 1")
    assert len(engine.splits) == before + 1


def test_cloud_plans_hold_no_secret(engine, spark):
    q = Q.table("lineitem").where((c("l_returnflag") == "R") & (c("l_quantity") < 24))
    frame = engine.walk(q)
    assert not vault.has_secret(frame.df, engine.vault)
    text = frame.df._jdf.queryExecution().toString()
    assert "l_returnflag" not in text and "PushedFilters" in text


def test_ids_are_unique_and_stable(spark, engine):
    t = engine.vault.tables["lineitem"]
    d = spark.read.parquet(t.path)
    ids.assert_unique(d, t.rid())
    assert d.agg(F.max(t.rid()) - F.min(t.rid()) + 1).first()[0] == t.rows
    names = list(t.anon.values())
    assert len(set(names)) == len(names)


def test_ledger_never_repeats(tmp_path):
    path = str(tmp_path / "ledger.json")
    a = ids.IdLedger(path).reserve("t", 10)
    b = ids.IdLedger(path).reserve("t", 5)
    assert (a, b) == (0, 11)


def test_null_rule_and_forgery(spark):
    empty = masksum.none
    d = spark.range(1).select(
        "id", masksum.make(F.lit(99).cast("bigint"), empty(), empty()).alias("forged"), masksum.add_plain(masksum.scale(masksum.encrypt(F.lit(7), F.lit(1), KEY), 0), 5).alias("lost"),
        masksum.encrypt(F.lit(None).cast("bigint"), F.lit(1), KEY).alias("nothing"),
    )
    d = masksum.decrypt(d, ["forged", "lost", "nothing"], KEY, "id")
    assert tuple(d.first())[1:] == (0, 0, None)
    e = spark.range(1).select("id", maskprod.make(F.lit(99).cast("bigint"), empty(), empty()).alias("forged"))
    assert maskprod.decrypt(e, "forged", KEY, "id").first().forged == 1


def test_zero_is_refused(spark):
    with pytest.raises(PySparkException, match="zero"):
        spark.range(1).select(maskprod.encrypt(F.col("id"), F.lit(1), KEY)).collect()


def test_group_edges(spark):
    m = [0, 1, -1, 2**62, -(2**62)]
    d = spark.createDataFrame([(i, v) for i, v in enumerate(m)], "id bigint, m bigint").select("id", masksum.encrypt(F.col("m"), F.col("id"), KEY).alias("c"))
    assert [r.c for r in masksum.decrypt(d, "c", KEY, "id").orderBy("id").collect()] == m


def test_fold_is_independent_of_partitions(spark):
    d = spark.range(5000).where("id % 7 < 4").withColumn("g", F.col("id") % 3)
    net = lambda x, f: {tuple(r) for r in agg.edges(x, ["g"], "id", {"w": F.lit(2)}, f).collect()}
    want = net(d, Features(fold=False))
    assert want == net(d.repartition(5), Features()) == net(d.coalesce(1), Features(pipeline=False))
    assert agg.edges(spark.range(0, 10_000, 1, 8).withColumn("rid", F.col("id")), [], "rid", {"w": F.lit(1)}, Features()).count() == 2


def test_order_and_equality(spark):
    d = spark.range(0, 3000, 7).select("id", properties.order(F.col("id"), KEY, 12).alias("o"), properties.det(F.col("id"), KEY).alias("e"), properties.det_native(F.col("id"), KEY).alias("n"))
    d = d.withColumn("back", properties.unorder(F.col("o"), KEY, 12)).withColumn("same", properties.undet(F.col("e"), KEY, "bigint"))
    got = d.orderBy("id").collect()
    codes = [r.o for r in got]
    assert codes == sorted(set(codes)) and all(r.back == r.id == r.same and r.e == r.n for r in got)
    with pytest.raises(PySparkException, match="domain"):
        spark.range(1).select(properties.order(F.lit(5000), KEY, 12)).collect()


def test_search(spark):
    d = spark.createDataFrame([(1, "Red blue"), (2, "bluebird"), (3, None)], "id int, t string").select("id", properties.search(F.col("t"), F.col("id"), KEY).alias("s"))
    assert [r.id for r in d.where(properties.matches(F.col("s"), properties.trapdoor(F.lit("blue"), KEY))).collect()] == [1]


def test_empty_groups_and_nulls(engine, same):
    q = Q.table("lineitem").where(c("l_quantity") > 60).agg([], total=Sum(c("l_extendedprice")))
    same(engine.run(q), "SELECT CAST(NULL AS BIGINT) AS total")


def test_keys():
    assert len(keys.generate()) == 16 and keys.derive(b"m", "a") != keys.derive(b"m", "b")
    with pytest.raises(ValueError):
        keys.generate(64)


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
