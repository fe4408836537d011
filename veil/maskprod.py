"""MaskProd: symmetric multiplicative encryption modulo 2**61 - 1, as Column functions.

A unit is masked by a generator raised to F(id). Zero isn't a unit and is refused; negative values are residues. Division is
division in the field: ``rational`` recovers small fractions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil.arith import P, generator_power, mulmod, powmod
from veil.ciphertext import fresh, is_null, make, net_rows, none, repeated
from veil.prf import prf_exponent

IDENTITY = 1
Q = P - 1


def residue(m: Column) -> Column:
    """Signed values to residues; zero raises."""
    m = m.cast("bigint")
    return F.when(m == 0, F.raise_error(F.lit("zero can't be encrypted multiplicatively: encode the column so that it isn't zero"))).otherwise(F.pmod(m, F.lit(P)))


def signed(r: Column) -> Column:
    return F.when(r > P // 2, r - P).otherwise(r)


def masked(m: Column, identifier: Column, key: bytes, telescope: bool = True) -> Column:
    e = prf_exponent(identifier, key)
    if telescope:
        e = F.pmod(e - prf_exponent(identifier + 1, key), F.lit(Q))
    return mulmod(residue(m), generator_power(e))


def encrypt(m: Column, identifier: Column, key: bytes, telescope: bool = True) -> Column:
    return fresh(masked(m, identifier, key, telescope), identifier, telescope)


def null() -> Column:
    return make(F.lit(1).cast("bigint"), none(), none())


def mul(a: Column, b: Column) -> Column:
    return make(mulmod(a["v"], b["v"]), F.concat(a["pos"], b["pos"]), F.concat(a["neg"], b["neg"]))


def mul_plain(c: Column, m) -> Column:
    return make(mulmod(c["v"], m % P if isinstance(m, int) else residue(m)), c["pos"], c["neg"])


def power(c: Column, m: int) -> Column:
    return make(powmod(c["v"], m), *repeated(c, m))


def inv(c: Column) -> Column:
    return power(c, -1)


def div(a: Column, b: Column) -> Column:
    return mul(a, inv(b))


def exponents(ids: DataFrame, keys: list[str], key: bytes, name: str = "veil_e") -> DataFrame:
    """Net rows (keys, id, card) to the exponent that takes the masks off: one power in place of one for each id."""
    d = lambda c: c.cast("decimal(19,0)")
    each = F.pmod(d(prf_exponent(F.col("id"), key)) * d(F.pmod(-F.col("card"), F.lit(Q))), d(F.lit(Q)))
    total = F.pmod(F.sum(each.cast("decimal(28,0)")), d(F.lit(Q)))
    return ids.groupBy(*keys).agg(total.cast("bigint").alias(name))


def decrypt(df: DataFrame, names: str | list[str], key: bytes, row: str) -> DataFrame:
    """Ciphertext columns in plain; row names a unique column. Give several columns in one call."""
    out = df
    for name in [names] if isinstance(names, str) else names:
        off = exponents(net_rows(df.select(F.col(row).alias("veil_row"), name), ["veil_row"], name), ["veil_row"], key).withColumnRenamed("veil_row", row)
        plain = signed(mulmod(F.col(name)["v"], generator_power(F.coalesce("veil_e", F.lit(0).cast("bigint")))))
        plain = F.when(is_null(F.col(name)), F.lit(IDENTITY).cast("bigint")).otherwise(plain)
        out = out.join(off, row, "left").withColumn(name, F.when(F.col(name).isNotNull(), plain)).drop("veil_e")
    return out


def rational(r: int, bound: int) -> tuple[int, int]:
    """The fraction n/d with |n|, d <= bound that a residue stands for; by the extended Euclidean algorithm, cut short."""
    a, b, x, y = P, r % P, 0, 1
    while b > bound:
        a, b, x, y = b, a % b, y, x - a // b * y
    if y == 0 or abs(y) > bound:
        raise ValueError("no fraction within the bound")
    return (b, y) if y > 0 else (-b, -y)
