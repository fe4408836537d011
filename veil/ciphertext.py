"""The inline form of a ciphertext, and what both schemes share.

``struct<v bigint, pos array<run>, neg array<run>>`` with run = ``struct<lo, hi, step, card>``. SQL NULL is no value at
all; a ciphertext with two empty lists is the null ciphertext, which decrypts to the identity whatever v holds.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil import compact

RUN = "struct<lo:bigint,hi:bigint,step:bigint,card:bigint>"
TYPE = f"struct<v:bigint,pos:array<{RUN}>,neg:array<{RUN}>>"


def run(lo: Column, hi: Column | None = None, card: int = 1) -> Column:
    one = F.lit(1).cast("bigint")
    return F.struct(lo.cast("bigint").alias("lo"), (lo if hi is None else hi).cast("bigint").alias("hi"), one.alias("step"), F.lit(card).cast("bigint").alias("card"))


def none() -> Column:
    return F.array().cast(f"array<{RUN}>")


def make(v: Column, pos: Column, neg: Column) -> Column:
    return F.struct(v.alias("v"), pos.alias("pos"), neg.alias("neg"))


def fresh(v: Column, identifier: Column, telescope: bool) -> Column:
    """The ciphertext of one value: the id is on, and when telescoped the next id is off."""
    made = make(v, F.array(run(identifier)), F.array(run(identifier + 1)) if telescope else none())
    return F.when(v.isNotNull(), made)


def repeated(c: Column, m: int | Column) -> tuple[Column, Column]:
    """Both lists with every id |m| times, swapped if m is negative, empty if it is zero."""
    size = F.abs(F.lit(m) if isinstance(m, int) else m).cast("bigint")
    times = lambda side: F.transform(c[side], lambda r: F.struct(r["lo"].alias("lo"), r["hi"].alias("hi"), r["step"].alias("step"), (r["card"] * size).alias("card")))
    if isinstance(m, int):
        return (none(), none()) if m == 0 else (times("pos"), times("neg")) if m > 0 else (times("neg"), times("pos"))
    pick = lambda a, b: F.when(m > 0, times(a)).when(m < 0, times(b)).otherwise(none())
    return pick("pos", "neg"), pick("neg", "pos")


def is_null(c: Column) -> Column:
    return (F.size(c["pos"]) == 0) & (F.size(c["neg"]) == 0)


def compacted(df: DataFrame, names: list[str], features: compact.Features | None = None) -> DataFrame:
    """Cancels, groups and folds the lists of ciphertext columns, row by row. For row-level results."""
    features = features or compact.Features()

    def sides(c):
        signed: dict[int, int] = {}
        for sign, side in ((1, "pos"), (-1, "neg")):
            for r in c[side]:
                for i in range(r["lo"], r["hi"] + 1, r["step"]):
                    signed[i] = signed.get(i, 0) + sign * r["card"]
        keys = ("lo", "hi", "step", "card")
        return tuple([dict(zip(keys, r, strict=True)) for r in runs] for runs in compact.lists(signed, features))

    def work(batches):
        for batch in batches:
            for name in names:
                out = []
                for c in batch.column(name).to_pylist():
                    if c is not None:
                        c["pos"], c["neg"] = sides(c)
                    out.append(c)
                k = batch.schema.get_field_index(name)
                batch = batch.set_column(k, batch.schema.field(k), pa.array(out, batch.schema.field(k).type))
            yield batch

    return df.mapInArrow(work, df.schema)


def net_rows(df: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Signed net cardinalities (keys, id, card) of a ciphertext column: cancels and groups in one aggregate."""
    ids = lambda side, sign: df.where(F.size(F.col(name)[side]) > 0).select(*keys, F.explode(F.col(name)[side]).alias("r")).select(*keys, F.explode(F.expr("sequence(r.lo, r.hi, r.step)")).alias("id"), (F.col("r.card") * sign).alias("card"))
    return ids("pos", 1).unionByName(ids("neg", -1)).groupBy(*keys, "id").agg(F.sum("card").alias("card")).where("card <> 0")
