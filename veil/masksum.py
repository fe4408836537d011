"""MaskSum: symmetric additive encryption modulo 2**64, as Column functions.

A value is masked by adding F(id); telescoped, F(id + 1) comes off again, so that sums over consecutive ids keep two
masks. Only encrypt and decrypt take a key; the operations need none and run anywhere.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil.arith import add64, mul64, neg64, sub64, sum64
from veil.ciphertext import fresh, is_null, make, net_rows, none, repeated
from veil.prf import prf, telescoped

IDENTITY = 0


def masked(m: Column, identifier: Column, key: bytes, telescope: bool = True) -> Column:
    """The value part alone; its lists follow from the id."""
    return add64(m.cast("bigint"), telescoped(identifier, key) if telescope else prf(identifier, key))


def random_id() -> Column:
    """63 uniform bits for the randomised form. Write the result before using it twice."""
    return F.shiftrightunsigned(F.xxhash64(F.expr("uuid()")), 1)


def encrypt(m: Column, identifier: Column, key: bytes, telescope: bool = True) -> Column:
    """identifier: the next counter value (stateful, the default of set-up) or random_id() of a written column."""
    return fresh(masked(m, identifier, key, telescope), identifier, telescope)


def null() -> Column:
    return make(F.lit(0).cast("bigint"), none(), none())


def add(a: Column, b: Column) -> Column:
    return make(add64(a["v"], b["v"]), F.concat(a["pos"], b["pos"]), F.concat(a["neg"], b["neg"]))


def add_plain(c: Column, m) -> Column:
    return make(add64(c["v"], m if isinstance(m, int) else m.cast("bigint")), c["pos"], c["neg"])


def scale(c: Column, m) -> Column:
    return make(mul64(c["v"], m), *repeated(c, m))


def neg(c: Column) -> Column:
    return make(neg64(c["v"]), c["neg"], c["pos"])


def sub(a: Column, b: Column) -> Column:
    return add(a, neg(b))


def total(df: DataFrame, keys: list[str], name: str) -> tuple[DataFrame, DataFrame]:
    """Sum of a ciphertext column by keys: values (keys, v) and net rows (keys, id, card)."""
    return df.groupBy(*keys).agg(sum64(F.col(name)["v"]).alias("v")), net_rows(df, keys, name)


def decrypt(df: DataFrame, names: str | list[str], key: bytes, row: str, grouped: bool = True) -> DataFrame:
    """Ciphertext columns in plain; row names a unique column. grouped: each distinct id's mask is made once.

    Ungrouped, every listed id is expanded and unmasked by itself, as often as it stands there. Several columns are read
    from df side by side: give them in one call.
    """
    out = df
    for name in [names] if isinstance(names, str) else names:
        rows = df.select(F.col(row).alias("veil_row"), name)  # whatever row is called
        if grouped:
            ids = net_rows(rows, ["veil_row"], name)
        else:
            each = lambda side, sign, name=name, rows=rows: rows.select("veil_row", F.explode(F.col(name)[side]).alias("r")).select("veil_row", F.explode(F.expr("sequence(r.lo, r.hi, r.step)")).alias("id"), F.col("r.card").alias("n")).select("veil_row", "id", F.explode(F.expr("sequence(1, n)")).alias("k"), F.lit(sign).cast("bigint").alias("card"))
            ids = each("pos", 1).unionByName(each("neg", -1))
        off = ids.groupBy(F.col("veil_row").alias(row)).agg(sum64(mul64(prf(F.col("id"), key), F.col("card"))).alias("veil_mask"))
        plain = F.when(is_null(F.col(name)), F.lit(IDENTITY).cast("bigint")).otherwise(sub64(F.col(name)["v"], F.coalesce("veil_mask", F.lit(0).cast("bigint"))))
        out = out.join(off, row, "left").withColumn(name, F.when(F.col(name).isNotNull(), plain)).drop("veil_mask")
    return out
