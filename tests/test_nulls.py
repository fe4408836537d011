"""Encrypted aggregates over nulls, against the same queries in plain."""

import pytest
from pyspark.sql import functions as F

from veil.compact import Features
from veil.ir import Col as c
from veil.ir import Count, If, Product, Sum
from veil.prf import prf, prf_native
from veil.query import Engine, Q
from veil.vault import Spec, Vault, has_secret

SPECS = {
    "g": Spec(("det",), "g"), "a": Spec(("sum", "prod", "paillier", "elgamal")), "b": Spec(("sum", "prod", "paillier", "elgamal")), "w": Spec(("public",)), "k": Spec(("det", "ord"), "k", 5),
}
ROWS = [
    (1, 5, 7, 2, 1), (1, None, 3, 4, 2), (1, 6, None, None, 3), (2, None, None, 1, 4), (2, None, 2, None, 5), (3, None, None, None, 6), (3, None, 4, 0, 7),
    (None, -8, 1, 3, 8), (None, 2, None, 5, 9), (4, 9, 9, -2, 10), (4, 1, 1, None, 11), (4, -3, 2, 7, 12),
]


@pytest.fixture(scope="module")
def engines(spark, tmp_path_factory):
    root = str(tmp_path_factory.mktemp("nulls"))
    d = spark.createDataFrame(ROWS, "g bigint, a bigint, b bigint, w bigint, k bigint").repartition(2)
    e = spark.createDataFrame([(1, 10), (2, None), (4, 30)], "h bigint, x bigint")
    vault, kept = Vault(paillier_bits=256), iter(range(10_000))
    vault.encrypt_table(d, "t", SPECS, f"{root}/t")
    vault.encrypt_table(e, "u", {"h": Spec(("det",), "g"), "x": Spec(("sum", "paillier"))}, f"{root}/u")

    def keep(df, tag):
        path = f"{root}/{tag}-{next(kept)}"
        df.write.parquet(path)
        return spark.read.parquet(path)

    return {s: Engine(spark, vault, {"t": d, "u": e}.__getitem__, keep, s) for s in ("sym", "asym", "switch")}


T = Q.table("t")
A, B, W = c("a"), c("b"), c("w")
SUMS = {
    "one": dict(s=Sum(A), r=Sum(B), n=Count(), m=Count(A)),
    "two": dict(s=Sum(A + B), r=Sum(A - B), q=Sum(A + A + 3 * B - A)),
    "weights": dict(s=Sum(A * W), r=Sum(B * (10 - W)), q=Sum(A + W), p=Sum(W)),
    "constants": dict(s=Sum(A + 5), r=Sum(7 - B), q=Sum(2 * A - 2 * A + B)),
    "conditions": dict(s=Sum(If(c("k") > 4, A)), r=Sum(If(W > 2, A * W) + B), q=Sum(If(c("k") > 30, A))),
}


@pytest.mark.parametrize("scheme", ["sym", "asym", "switch"])
@pytest.mark.parametrize("name", SUMS)
def test_sums(engines, scheme, name):
    e = engines[scheme]
    for by in ([], ["g"]):
        q = T.agg(by, **SUMS[name])
        key = lambda d: sorted((tuple(r) for r in d.collect()), key=repr)
        assert key(e.run(q)) == key(e.plain(q)), (name, by)
        assert key(e.with_(features=Features(rewrite=False, pipeline=False, fold=False)).run(q)) == key(e.plain(q))


def test_products(engines):
    e = engines["sym"]
    for q in (T.agg(["g"], p=Product(A), r=Product(A * B)), T.agg(["g"], p=Product(A * A * B), r=Product(3 * B), n=Count()), T.where(W > 0).agg([], p=Product(B * W))):
        key = lambda d: sorted((tuple(r) for r in d.collect()), key=repr)
        assert key(e.run(q)) == key(e.plain(q))
        assert key(e.with_(features=Features(rewrite=False)).run(q)) == key(e.plain(q))


def test_asymmetric_products(engines):
    e = engines["asym"]
    q = T.agg(["g"], p=Product(A), r=Product(A * B), n=Count())
    key = lambda d: sorted((tuple(r) for r in d.collect()), key=repr)
    assert key(e.run(q)) == key(e.plain(q))


def test_audit_sees_keys(engines, spark):
    e = engines["sym"]
    e.run(T.where(c("k") > 3).agg(["g"], s=Sum(A * W), p=Product(B))).collect()
    assert e.plans and not any(has_secret(d, e.vault) for d in e.plans)
    assert has_secret(spark.range(3).select(prf(F.col("id"), e.vault.key("sum"))), e.vault)
    assert has_secret(spark.range(3).select(prf_native(F.col("id"), e.vault.key("prod"))), e.vault)


def test_left_join(engines):
    e = engines["sym"]
    q = T.join(Q.table("u"), ("g", "h"), how="left").agg(["g"], s=Sum(c("x")), r=Sum(A + c("x")), q=Sum(If(W > 2, c("x")) + A))
    key = lambda d: sorted((tuple(r) for r in d.collect()), key=repr)
    assert key(e.run(q)) == key(e.plain(q))


def test_rows_with_nulls(engines):
    e = engines["sym"]
    got = e.run(T.client(lambda d: d.select("g", "a", "b", "w", "k")))
    assert sorted(map(tuple, got.collect()), key=repr) == sorted(ROWS, key=repr)
    assert got.where(F.col("a").isNull()).count() == 5
