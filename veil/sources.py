"""Reading plaintext on the trusted side and writing encrypted tables, clustered or bucketed for what queries do with them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def parquet(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def csv(spark: SparkSession, path: str, schema: str, **options) -> DataFrame:
    """The schema is required: inference would read the data twice."""
    return spark.read.schema(schema).options(**{"header": True, "mode": "FAILFAST", **options}).csv(path)


def json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).option("mode", "FAILFAST").json(path)


def orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def ranged(df: DataFrame, path: str, code: str, files: int | None = None, mode: str = "overwrite") -> None:
    """Files by ranges of an order code, so that row groups' statistics prune range filters."""
    d = df.repartitionByRange(files, code) if files else df.repartitionByRange(code)
    d.sortWithinPartitions(code).write.mode(mode).parquet(path)


def bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table bucketed by an equality column: joins on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
