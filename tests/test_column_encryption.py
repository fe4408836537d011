"""Columns are encrypted by powers from a table, not by an exponentiation a value."""

from pyspark.sql import functions as F

from veil.baselines import paillier


def test_masks_are_fresh_residues(spark, monkeypatch):
    k = paillier.generate(256)
    values = [0, 5, 5, -7, 2**62, -(2**62)]
    made = [k.public.column_enc(v) for v in values]
    assert [k.dec(c) for c in made] == values and len(set(made)) == len(made)
    assert k.dec(k.public.add(made[1], made[3])) == -2
    monkeypatch.setattr(paillier.Public, "enc", lambda *_: 1 / 0)
    d = spark.createDataFrame([(v,) for v in [*values, None]], "v bigint").select("v", paillier.encrypt_udf(k.public)("v").alias("c"))
    assert d.where(~F.col("v").eqNullSafe(paillier.decrypt_udf(k)("c"))).count() == 0
