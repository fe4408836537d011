"""ElGamal over a safe-looking prime field: asymmetric multiplicative encryption with two parts for each value."""

from __future__ import annotations

import secrets
from dataclasses import dataclass
from functools import lru_cache

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veil.agg import folded
from veil.baselines.paillier import prime
from veil.baselines.powers import Powers


@dataclass(frozen=True)
class Key:
    p: int
    g: int
    x: int
    h: int

    def enc(self, m: int) -> tuple[int, int]:
        if m % self.p == 0:
            raise ValueError("zero can't be encrypted multiplicatively")
        r = secrets.randbelow(self.p - 2) + 1
        return pow(self.g, r, self.p), m % self.p * pow(self.h, r, self.p) % self.p

    def dec(self, c: tuple[int, int]) -> int:
        m = c[1] * pow(c[0], self.p - 1 - self.x, self.p) % self.p
        return m if m <= self.p // 2 else m - self.p

    def mul(self, a, b):
        return a[0] * b[0] % self.p, a[1] * b[1] % self.p

    def mul_plain(self, c, m):
        return c[0], c[1] * m % self.p

    def power(self, c, m):
        return pow(c[0], m, self.p), pow(c[1], m, self.p)

    def inv(self, c):
        return self.power(c, -1)

    def div(self, a, b):
        return self.mul(a, self.inv(b))

    @property
    def width(self) -> int:
        return (self.p.bit_length() + 7) // 8


def generate(bits: int = 2048, p: int | None = None) -> Key:
    """A key over a new prime, or over a given one."""
    p = p or prime(bits)
    g, x = 3, secrets.randbelow(p - 2) + 1
    return Key(p, g, x, pow(g, x, p))


@lru_cache(maxsize=4)
def bases(p: int, *given: int) -> list[Powers]:
    return [Powers(base, p, p.bit_length()) for base in given]


def encrypt_all(key: Key, values: list[int]) -> list[tuple[int, int]]:
    """``Key.enc`` of many values, with an exponent of its own each."""
    if any(m % key.p == 0 for m in values):
        raise ValueError("zero can't be encrypted multiplicatively")
    g, h = bases(key.p, key.g, key.h)
    digits = g.digits([secrets.randbelow(key.p - 2) + 1 for _ in values])
    return [(a, m * b % key.p) for a, b, m in zip(g.of(digits), h.of(digits), values, strict=True)]


def encrypt_udf(key: Key):
    width = key.width

    @F.arrow_udf("struct<a:binary,b:binary>")
    def enc(m: pa.Array) -> pa.Array:
        made = iter(encrypt_all(key, m.drop_null().to_pylist()))
        pairs = [tuple(x.to_bytes(width, "big") for x in next(made)) if known else (None, None) for known in m.is_valid().to_pylist()]
        return pa.StructArray.from_arrays([pa.array([x[k] for x in pairs], pa.binary()) for k in (0, 1)], ["a", "b"])

    return enc


def total(df: DataFrame, keys: list[str], columns: list[str], key: Key) -> DataFrame:
    """Homomorphic products of struct columns by keys: partial in each task, then by group. Null for groups without a value."""
    p, width = key.p, key.width
    flat = [f"{c}_{x}" for c in columns for x in "ab"]
    d = df.select(*keys, *(F.col(f"{c}.{x}").alias(f"{c}_{x}") for c in columns for x in "ab"))
    schema = d.schema

    def fold(table: pa.Table) -> pa.Table:
        acc: dict[tuple, list] = {}
        data = [table.column(k).to_pylist() for k in keys]
        values = [table.column(c).to_pylist() for c in flat]
        for i in range(table.num_rows):
            own = acc.setdefault(tuple(k[i] for k in data), [None] * len(flat))
            for j, v in enumerate(values):
                if v[i] is not None:
                    x = int.from_bytes(v[i], "big")
                    own[j] = x if own[j] is None else own[j] * x % p
        rows = list(acc.items())
        out = [pa.array([k[j] for k, _ in rows], table.schema.field(j).type) for j in range(len(keys))]
        out += [pa.array([None if v[j] is None else v[j].to_bytes(width, "big") for _, v in rows], pa.binary()) for j in range(len(flat))]
        return pa.Table.from_arrays(out, [*keys, *flat])

    part = d.mapInArrow(folded(fold), schema)
    if not keys:
        whole = part.withColumn("veil_all", F.lit(1)).groupBy("veil_all").applyInArrow(lambda t: fold(t.drop_columns(["veil_all"])), schema)
    else:
        whole = part.groupBy(*keys).applyInArrow(fold, schema)
    return whole.select(*keys, *(F.struct(F.col(f"{c}_a").alias("a"), F.col(f"{c}_b").alias("b")).alias(c) for c in columns))


def decrypt_udf(key: Key):
    @F.pandas_udf("bigint")
    def dec(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None else key.dec((int.from_bytes(x, "big"), int.from_bytes(y, "big"))) for x, y in zip(a, b, strict=True)]).astype("Int64")

    return lambda c: dec(F.col(c)["a"], F.col(c)["b"])


def product(df: DataFrame, keys: list[str], column: str, key: Key) -> DataFrame:
    """(keys, product in plain) of a struct column."""
    return total(df, keys, [column], key).select(*keys, decrypt_udf(key)(column).alias(column))
