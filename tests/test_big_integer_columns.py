"""Slow columns: batches of powers under Paillier and ElGamal, exact values, and tasks of so many rows."""

import pytest
from pyspark.sql import functions as F

from veil.baselines import elgamal, paillier
from veil.vault import TASK_ROWS, Spec, Vault

VALUES = [1, -1, 7, 7, 2**53 + 1, -(2**62) - 1, 2**63 - 1]


@pytest.mark.parametrize("bits", [256, 1024])
def test_batches_decrypt(bits):
    k, e = paillier.generate(bits), elgamal.generate(bits)
    for key in (k, k.public):
        made = paillier.encrypt_all(key, [*VALUES, 0])
        assert [k.dec(c) for c in made] == [*VALUES, 0] and len(set(made)) == len(made)
        assert paillier.encrypt_all(key, []) == []
    made = elgamal.encrypt_all(e, VALUES)
    assert [e.dec(c) for c in made] == VALUES and len({a for a, _ in made}) == len(made)
    assert elgamal.encrypt_all(e, []) == []
    with pytest.raises(ValueError):
        elgamal.encrypt_all(e, [1, e.p])


def test_batches_of_many_rows():
    k, e = paillier.generate(128), elgamal.generate(p=2**61 - 1)
    values = list(range(1, 1500))
    assert [k.dec(c) for c in paillier.encrypt_all(k, values)] == values
    assert [e.dec(c) for c in elgamal.encrypt_all(e, values)] == values


def test_values_beside_nulls_stay_exact(spark):
    k, e = paillier.generate(256), elgamal.generate(256)
    d = spark.createDataFrame([(v,) for v in [*VALUES, None]], "v bigint").coalesce(1)
    d = d.select("v", paillier.encrypt_udf(k)("v").alias("c"), elgamal.encrypt_udf(e)("v").alias("x")).localCheckpoint()
    rows = d.collect()
    assert [r.v for r in rows if r.c is not None] == VALUES
    assert [k.dec(int.from_bytes(r.c, "big")) for r in rows if r.c] == VALUES
    assert [e.dec(tuple(int.from_bytes(x, "big") for x in r.x)) for r in rows if r.v] == VALUES
    assert [r.x.a for r in rows if r.v is None] == [None]


def test_one_file_is_dealt_to_tasks(spark, tmp_path):
    n = 2 * TASK_ROWS + 5
    vault = Vault(paillier_bits=64)
    table = vault.encrypt_table(spark.range(0, n, 1, 1).withColumn("v", F.col("id") % 9 + 1), "t", {"id": Spec(("public",)), "v": Spec(("sum", "paillier"))}, str(tmp_path / "t"))
    d = spark.read.parquet(table.path).withColumn("file", F.input_file_name())
    assert d.select("file").distinct().count() == 3
    secret, block = vault.paillier, vault.block("t", "v")
    own = vault.plain(F.col(table.anon["v/sum"]), table.specs["v"], "sum", F.col(table.rid()) + block)
    other = paillier.decrypt_udf(secret)(table.anon["v/paillier"])
    assert d.where((own != other) | (own != F.col(table.anon["id/public"]) % 9 + 1)).count() == 0 and d.count() == n


def test_order_codes_of_one_file_are_dealt_to_tasks(spark, tmp_path):
    n, spec = TASK_ROWS + 5, Spec(("sum", "ord"), "v", 15)
    vault = Vault()
    table = vault.encrypt_table(spark.range(0, n, 1, 1).select((F.col("id") * 7 % n).alias("v")), "t", {"v": spec}, str(tmp_path / "t"))
    d = spark.read.parquet(table.path).withColumn("file", F.input_file_name())
    assert d.select("file").distinct().count() == 2
    own = vault.plain(F.col(table.anon["v/sum"]), spec, "sum", F.col(table.rid()) + vault.block("t", "v"))
    assert d.where(own != vault.plain(F.col(table.anon["v/ord"]), spec, "ord")).count() == 0
    assert d.select(own.alias("v")).distinct().count() == n
