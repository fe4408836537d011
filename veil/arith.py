"""Modular arithmetic as Columns that stay inside whole-stage codegen.

Modulo 2**64 on BIGINT: Spark's ANSI arithmetic raises on overflow, so sums and products are put together from halves with
bit operations, which never overflow. Aggregates sum three limbs of 22 bits, exact up to 2**41 rows of a group.
Modulo the Mersenne prime 2**61 - 1: products of two residues fit DECIMAL(38, 0).
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

P = (1 << 61) - 1
GENERATOR = 37
M32 = (1 << 32) - 1
LIMB = 22
MLIMB = (1 << LIMB) - 1


def _long(x) -> Column:
    if isinstance(x, int):
        return F.lit(x if x < 1 << 63 else x - (1 << 64)).cast("bigint")
    return x


def _halves(x: Column) -> tuple[Column, Column]:
    return x.bitwiseAND(F.lit(M32)), F.shiftrightunsigned(x, 32)


def _join(lo: Column, hi: Column) -> Column:
    """lo + 2**32 hi modulo 2**64; lo may have carried."""
    return F.shiftleft(hi + F.shiftrightunsigned(lo, 32), 32).bitwiseOR(lo.bitwiseAND(F.lit(M32)))


def add64(a, b) -> Column:
    (al, ah), (bl, bh) = _halves(_long(a)), _halves(_long(b))
    return _join(al + bl, ah + bh)


def neg64(a) -> Column:
    return add64(F.bitwise_not(_long(a)), 1)


def sub64(a, b) -> Column:
    (al, ah), (bl, bh) = _halves(_long(a)), _halves(F.bitwise_not(_long(b)))
    return _join(al + bl + 1, ah + bh)


def mul64(a, k) -> Column:
    """a times a plaintext k, |k| < 2**30, modulo 2**64. A column k is bounded by its encoding."""
    if isinstance(k, int) and abs(k) >= 1 << 30:
        out = None  # by digits of 29 bits
        sign, k, at = (-1 if k < 0 else 1), abs(k) % (1 << 64), 0
        while k:
            part = F.shiftleft(mul64(a, k & ((1 << 29) - 1)), at)
            out, k, at = part if out is None else add64(out, part), k >> 29, at + 29
        return out if sign > 0 else neg64(out)
    size = F.lit(abs(k)).cast("bigint") if isinstance(k, int) else F.abs(k).cast("bigint")
    lo, hi = _halves(_long(a))
    product = _join(lo * size, hi * size)
    if isinstance(k, int):
        return product if k >= 0 else neg64(product)
    return F.when(k < 0, neg64(product)).otherwise(product)


def sum64(v: Column) -> Column:
    """Aggregate: the sum modulo 2**64; null for no values."""
    limb = lambda by: F.sum(F.shiftrightunsigned(v, by).bitwiseAND(F.lit(MLIMB)))
    lo, mid, hi = limb(0), limb(LIMB), limb(2 * LIMB)
    return add64(add64(lo, F.shiftleft(mid, LIMB)), F.shiftleft(hi, 2 * LIMB))


def mulmod(a, b) -> Column:
    """Product modulo P, as BIGINT."""
    d = lambda x: (F.lit(x) if isinstance(x, int) else x).cast("decimal(19,0)")
    return F.pmod(d(a) * d(b), F.lit(P).cast("decimal(19,0)")).cast("bigint")


def powmod(a: Column, m: int) -> Column:
    """a to a literal m modulo P; negative m through the group's order. Small powers are native, others an Arrow UDF by squaring."""
    m %= P - 1
    if m == 0:
        return F.when(a.isNotNull(), F.lit(1).cast("bigint"))
    if m <= 3:
        out = a
        for _ in range(m - 1):
            out = mulmod(out, a)
        return out

    @F.pandas_udf("bigint")
    def power(v: pd.Series) -> pd.Series:
        known = v.notna().to_numpy()
        base, out, k = v.fillna(1).to_numpy().astype(np.uint64), None, m
        while k:
            if k & 1:
                out = base if out is None else np_mulmod(out, base)
            base, k = np_mulmod(base, base), k >> 1
        return pd.Series(out.astype(np.int64)).where(known).astype("Int64")

    return power(a)


def generator_power(e: Column) -> Column:
    """GENERATOR to e modulo P for 0 <= e < 2**61: a table look-up for each byte and seven products, in NumPy.

    An Arrow UDF, and the trusted side's only one: unrolled into native decimals it is ten times slower.
    """
    return _powers()(e)


def _powers():
    tables = np.array([[pow(GENERATOR, d << 8 * w, P) for d in range(256)] for w in range(8)], np.uint64)

    @F.pandas_udf("bigint")
    def power(e: pd.Series) -> pd.Series:
        known = e.notna().to_numpy()
        x = e.fillna(0).to_numpy().astype(np.uint64)
        out = tables[0][x & np.uint64(255)]
        for w in range(1, 8):
            out = np_mulmod(out, tables[w][(x >> np.uint64(8 * w)) & np.uint64(255)])
        return pd.Series(out.astype(np.int64)).where(known).astype("Int64")

    return power


def np_mulmod(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products modulo P of uint64 residues."""
    u = np.uint64
    a1, a0, b1, b0 = a >> u(31), a & u((1 << 31) - 1), b >> u(31), b & u((1 << 31) - 1)
    mid, low = a1 * b0 + a0 * b1, a0 * b0
    t = u(2) * a1 * b1 + (mid >> u(30)) + ((mid & u((1 << 30) - 1)) << u(31)) + (low & u(P)) + (low >> u(61))
    t = (t & u(P)) + (t >> u(61))
    return np.where(t >= u(P), t - u(P), t)


def np_product(v: np.ndarray) -> int:
    """Product modulo P by halving."""
    v = v.astype(np.uint64)
    while len(v) > 1:
        if len(v) % 2:
            v = np.append(v, np.uint64(1))
        v = np_mulmod(v[::2], v[1::2])
    return int(v[0]) if len(v) else 1
