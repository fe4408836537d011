"""Joins over order-encrypted columns, and running encrypted sums. Both sides' codes must be of one order domain."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from veil.arith import LIMB, MLIMB, add64, sub64


def asof(left: DataFrame, right: DataFrame, on: list[str], time: str, values: list[str]) -> DataFrame:
    """For each left row the values of the latest right row at or before its time: a union and one window by key.

    on, time: of one name in both. A key that holds most rows is one sorted stream, which spills but isn't split.
    """
    l = left.select("*", *(F.lit(None).cast(right.schema[v].dataType).alias(f"r_{v}") for v in values), F.lit(1).alias("veil_side"))  # noqa: E741
    r = right.select(*on, time, *(F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns if c not in [*on, time]), *(F.col(v).alias(f"r_{v}") for v in values), F.lit(0).alias("veil_side"))
    w = Window.partitionBy(*on).orderBy(time, "veil_side").rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r)
    for v in values:
        both = both.withColumn(f"r_{v}", F.last(f"r_{v}", ignorenulls=True).over(w))
    return both.where("veil_side = 1").drop("veil_side")


def in_range(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: int) -> DataFrame:
    """Pairs with lo <= at <= hi: ranges are listed in every bin of the given width that they touch, points in their own."""
    p = points.withColumn("veil_bin", F.floor(F.col(at) / width))
    r = ranges.withColumn("veil_bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(r, "veil_bin").where((F.col(at) >= F.col(lo)) & (F.col(at) <= F.col(hi))).drop("veil_bin")


def running_values(df: DataFrame, by: list[str], order: str, value: Column, name: str) -> DataFrame:
    """Running sums modulo 2**64 by key, in order of a code. Ids are the rows' up to there; for a stretch of consecutive rows
    its first id and the one after its last."""
    w = Window.partitionBy(*by).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumn(name, sum64_over(value, w))


def sum64_over(value: Column, w) -> Column:
    limb = lambda by: F.sum(F.shiftrightunsigned(value, by).bitwiseAND(F.lit(MLIMB))).over(w)
    return add64(add64(limb(0), F.shiftleft(limb(LIMB), LIMB)), F.shiftleft(limb(2 * LIMB), 2 * LIMB))


def frame_value(running: Column, before: Column) -> Column:
    """The sum of a frame from two running sums."""
    return sub64(running, F.coalesce(before, F.lit(0).cast("bigint")))


