"""Queries that once stopped at a constant cover the whole table."""

from veil.workloads import extras


def test_prf_forms_beyond_two_million(spark, monkeypatch):
    d = spark.createDataFrame([(1_999_999,), (2_000_000,), (2_000_007,)], "e_id bigint")
    monkeypatch.setattr(extras, "logical", lambda *_: d)
    assert tuple(extras.prf_forms(spark, None).first()) == (3, 0, 3)
