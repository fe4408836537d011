"""Paillier: asymmetric additive encryption, big integers in Arrow UDFs. The textbook scheme with generator n + 1."""

from __future__ import annotations

import math
import secrets
from dataclasses import dataclass
from functools import lru_cache

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from veil.agg import folded
from veil.baselines.powers import Powers


def is_prime(n: int, rounds: int = 24) -> bool:
    if n < 2 or any(n % p == 0 and n != p for p in (2, 3, 5, 7, 11, 13, 17, 19, 23, 29, 31, 37)):
        return False
    d, r = n - 1, 0
    while d % 2 == 0:
        d, r = d // 2, r + 1
    for _ in range(rounds):
        x = pow(secrets.randbelow(n - 3) + 2 if n > 4 else 2, d, n)
        if x in (1, n - 1):
            continue
        for _ in range(r - 1):
            x = x * x % n
            if x == n - 1:
                break
        else:
            return False
    return True


def prime(bits: int) -> int:
    while True:
        p = secrets.randbits(bits) | 1 | 3 << bits - 2
        if is_prime(p):
            return p


@dataclass(frozen=True)
class Public:
    n: int

    @property
    def width(self) -> int:
        """Bytes of a ciphertext."""
        return (2 * self.n.bit_length() + 7) // 8

    def column_enc(self, m: int) -> int:
        """enc for many values: the mask is a fresh power of one random n-th residue of the process, from a table."""
        return (1 + m % self.n * self.n) * residue(self.n) % (self.n * self.n)

    def enc(self, m: int) -> int:
        n2 = self.n * self.n
        return (1 + m % self.n * self.n) * pow(secrets.randbelow(self.n - 1) + 1, self.n, n2) % n2

    def add(self, a: int, b: int) -> int:
        return a * b % (self.n * self.n)

    def add_plain(self, c: int, m: int) -> int:
        return c * (1 + m % self.n * self.n) % (self.n * self.n)

    def scale(self, c: int, m: int) -> int:
        return pow(c, m, self.n * self.n)

    def neg(self, c: int) -> int:
        return self.scale(c, -1)

    def sub(self, a: int, b: int) -> int:
        return self.add(a, self.neg(b))


@lru_cache(maxsize=4)
def powers(n: int) -> list[list[int]]:
    """For a random n-th residue h and each byte k of an exponent of half the key's bits: h ** (d << 8 * k) for d up to 255."""
    n2 = n * n
    h, tables = pow(secrets.randbelow(n - 1) + 1, 2 * n, n2), []
    for _ in range(-(-n.bit_length() // 16)):
        row = [1]
        for _ in range(255):
            row.append(row[-1] * h % n2)
        tables.append(row)
        h = row[-1] * h % n2
    return tables


def residue(n: int) -> int:
    """A random n-th residue modulo n ** 2: the exponent is drawn anew each time."""
    tables, n2 = powers(n), n * n
    out = 1
    for row, d in zip(tables, secrets.token_bytes(len(tables)), strict=True):
        out = out * row[d] % n2
    return out


@dataclass(frozen=True)
class Secret:
    public: Public
    lam: int
    mu: int
    primes: tuple[int, int]

    def dec(self, c: int) -> int:
        n = self.public.n
        m = (pow(c, self.lam, n * n) - 1) // n * self.mu % n
        return m if m <= n // 2 else m - n


def generate(bits: int = 2048) -> Secret:
    p, q = prime(bits // 2), prime(bits // 2)
    while p == q:
        q = prime(bits // 2)
    lam = math.lcm(p - 1, q - 1)
    return Secret(Public(p * q), lam, pow(lam, -1, p * q), (p, q))


@lru_cache(maxsize=4)
def masks(n: int, moduli: tuple[int, ...]) -> list[Powers]:
    """Powers of a random n-th residue by modulus, exponents of half the bits of n, or of a factor's bits modulo its square."""
    h = pow(secrets.randbelow(n - 1) + 1, 2 * n, n * n)
    return [Powers(h % m, m, -(-m.bit_length() // (4 if len(moduli) == 1 else 2))) for m in moduli]


def encrypt_all(key: Public | Secret, values: list[int]) -> list[int]:
    """Ciphertexts of many values, with masks of fresh random exponents. Who has the secret key works modulo the factors' squares."""
    public = key if isinstance(key, Public) else key.public
    n, n2 = public.n, public.n * public.n
    moduli = (n2,) if key is public else tuple(p * p for p in key.primes)
    made = [t.of(t.random(len(values))) for t in masks(n, moduli)]
    if len(moduli) == 1:
        [residues] = made
    else:
        p2, q2 = moduli
        inverse = pow(p2, -1, q2)
        residues = [a + p2 * ((b - a) * inverse % q2) for a, b in zip(*made, strict=True)]
    out = [r + r % n * m % n * n for r, m in zip(residues, values, strict=True)]
    return [c - n2 if c >= n2 else c for c in out]


def encrypt_udf(key: Public | Secret):
    width = (key if isinstance(key, Public) else key.public).width

    @F.arrow_udf("binary")
    def enc(m: pa.Array) -> pa.Array:
        values = iter(encrypt_all(key, m.drop_null().to_pylist()))
        return pa.array([next(values).to_bytes(width, "big") if known else None for known in m.is_valid().to_pylist()], pa.binary())

    return enc


def decrypt_udf(secret: Secret):
    @F.pandas_udf("bigint")
    def dec(c: pd.Series) -> pd.Series:
        return c.map(lambda v: None if v is None else secret.dec(int.from_bytes(v, "big"))).astype("Int64")

    return dec


def scale_udf(public: Public):
    width = public.width

    @F.pandas_udf("binary")
    def scaled(c: pd.Series, m: pd.Series) -> pd.Series:
        return pd.Series([None if a is None or pd.isna(k) else public.scale(int.from_bytes(a, "big"), int(k)).to_bytes(width, "big") for a, k in zip(c, m, strict=True)])

    return scaled


def total(df: DataFrame, keys: list[str], columns: list[str], public: Public) -> DataFrame:
    """Homomorphic sums of binary columns by keys: products modulo n**2, partial in each task, then final by group."""
    n2, width = public.n * public.n, public.width
    d = df.select(*keys, *columns)
    schema = d.schema

    def fold(table: pa.Table) -> pa.Table:
        acc: dict[tuple, list] = {}
        data = [table.column(k).to_pylist() for k in keys]
        values = [table.column(c).to_pylist() for c in columns]
        for i in range(table.num_rows):
            own = acc.setdefault(tuple(k[i] for k in data), [None] * len(columns))
            for j, v in enumerate(values):
                if v[i] is not None:
                    x = int.from_bytes(v[i], "big")
                    own[j] = x if own[j] is None else own[j] * x % n2
        rows = list(acc.items())
        out = [pa.array([k[j] for k, _ in rows], table.schema.field(j).type) for j in range(len(keys))]
        out += [pa.array([None if v[j] is None else v[j].to_bytes(width, "big") for _, v in rows], pa.binary()) for j in range(len(columns))]
        return pa.Table.from_arrays(out, [*keys, *columns])

    part = d.mapInArrow(folded(fold), schema)
    if not keys:
        part = part.withColumn("veil_all", F.lit(1))
        return part.groupBy("veil_all").applyInArrow(lambda t: fold(t.drop_columns(["veil_all"])), schema)
    return part.groupBy(*keys).applyInArrow(fold, schema)


@dataclass(frozen=True)
class Packed:
    """Several values in one plaintext, each in a slot of value_bits + pad_bits. Scaling and negation aren't supported."""

    secret: Secret
    slots: int = 21
    value_bits: int = 64
    pad_bits: int = 32

    def __post_init__(self):
        if self.slots * (self.value_bits + self.pad_bits) >= self.secret.public.n.bit_length():
            raise ValueError("the key is too short for so many slots")

    def enc(self, values) -> int:
        w, bias = self.value_bits + self.pad_bits, 1 << self.value_bits - 1
        return self.secret.public.enc(sum((int(v) + bias) << w * k for k, v in enumerate(values)))

    def add(self, a: int, b: int) -> int:
        return self.secret.public.add(a, b)

    def add_plain(self, c: int, values) -> int:
        w = self.value_bits + self.pad_bits
        return self.secret.public.add_plain(c, sum(int(v) << w * k for k, v in enumerate(values)))

    def dec(self, c: int, added: int = 1, count: int | None = None) -> list[int]:
        """added: how many ciphertexts were summed, as each has brought its bias along."""
        n, w, bias = self.secret.public.n, self.value_bits + self.pad_bits, 1 << self.value_bits - 1
        m = self.secret.dec(c) % n
        return [(m >> w * k & (1 << w) - 1) - added * bias for k in range(count or self.slots)]

    def scale(self, c, m):
        raise NotImplementedError("PackedPaillier can't multiply by a plaintext")

    def neg(self, c):
        raise NotImplementedError("PackedPaillier can't negate")

    def sub(self, a, b):
        raise NotImplementedError("PackedPaillier can't subtract")


def packed_column(df: DataFrame, column: str, row: str, packed: Packed) -> DataFrame:
    """(block, c): rows numbered by row, slots values to a ciphertext."""

    @F.pandas_udf("binary")
    def enc(lists: pd.Series) -> pd.Series:
        width = packed.secret.public.width
        return lists.map(lambda v: packed.enc([x["v"] for x in sorted(v, key=lambda x: x["k"])]).to_bytes(width, "big"))

    d = df.groupBy(F.floor(F.col(row) / packed.slots).alias("block"))
    return d.agg(F.collect_list(F.struct(F.pmod(F.col(row), F.lit(packed.slots)).alias("k"), F.col(column).alias("v"))).alias("vs")).select("block", enc("vs").alias("c"))


