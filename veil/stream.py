"""Streams of masked values. The published system has none: all in here is an extension.

Values arrive with a public time and are summed by window and key. The value side is a native sum; the ids of a window are
its net edges, kept as rows, so the state is what hasn't cancelled. Ids of a micro-batch are a block of the ledger.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veil.arith import sum64


def source(spark, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def windowed_values(stream: DataFrame, time: str, late: str, width: str, keys: list[str], value: str, slide: str | None = None) -> DataFrame:
    """Sums modulo 2**64 by window and key; final once the watermark has passed. slide: for overlapping windows."""
    w = F.window(time, width, slide) if slide else F.window(time, width)
    return stream.withWatermark(time, late).groupBy(w.alias("window"), *keys).agg(sum64(F.col(value)).alias(value), F.count(F.lit(1)).alias("n"))


def windowed_edges(stream: DataFrame, time: str, late: str, width: str, keys: list[str], rid: str) -> DataFrame:
    """Net ids by window and key: a row's own id on, the next one off; consecutive rows of a window cancel."""
    ends = F.explode(F.array(F.struct(F.col(rid).alias("id"), F.lit(1).alias("card")), F.struct((F.col(rid) + 1).alias("id"), F.lit(-1).alias("card"))))
    d = stream.withWatermark(time, late).select(time, *keys, ends.alias("e")).select(time, *keys, "e.id", "e.card")
    return d.groupBy(F.window(time, width).alias("window"), *keys, "id").agg(F.sum("card").alias("card"))


def sessions(stream: DataFrame, time: str, late: str, gap: str, keys: list[str], value: str) -> DataFrame:
    s = stream.withWatermark(time, late)
    return s.groupBy(F.session_window(time, gap).alias("session"), *keys).agg(sum64(F.col(value)).alias(value), F.count(F.lit(1)).alias("n"))


def deduplicated(stream: DataFrame, time: str, late: str, keys: list[str]) -> DataFrame:
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)


def drain(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> None:
    """Runs a streaming query over what is there and stops. The sink is a memory table: for small results."""
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
