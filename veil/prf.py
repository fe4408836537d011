"""The pseudorandom function: AES over 64-bit ids. Trusted side only."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from veil import aes
from veil.arith import P


def block(identifier: Column, key: bytes) -> Column:
    """One AES block of the id's eight bytes."""
    raw = F.unhex(F.lpad(F.hex(identifier.cast("bigint")), 16, "0"))
    return F.aes_encrypt(raw, F.lit(key), F.lit("ECB"), F.lit("PKCS"))


def word(binary: Column, at: int = 1, size: int = 8) -> Column:
    """Bytes of a block as BIGINT (two's complement for eight of them)."""
    return F.conv(F.hex(F.substring(binary, at, size)), 16, -10).cast("bigint")


def prf(identifier: Column, key: bytes) -> Column:
    """F(id) in the integers modulo 2**64: the first eight bytes of the id's block. An Arrow UDF with the key in its closure."""
    return _word(key)(identifier.cast("bigint"))


def prf_native(identifier: Column, key: bytes) -> Column:
    """The same by Spark's own aes_encrypt."""
    return word(block(identifier, key))


def telescoped(identifier: Column, key: bytes) -> Column:
    """F(id) - F(id + 1): each mask of a run of ids is made once."""
    @F.pandas_udf("bigint")
    def mask(i: pd.Series) -> pd.Series:
        return _map(i, lambda x: aes.words(x, key) - aes.words(x + 1, key) if len(x) < 2 else _difference(x, key))

    return mask(identifier.cast("bigint"))


def _difference(x: np.ndarray, key: bytes) -> np.ndarray:
    both = aes.words(np.concatenate([x, x + 1]), key)
    return both[: len(x)] - both[len(x) :]


def _map(i: pd.Series, f) -> pd.Series:
    known = i.notna().to_numpy()
    out = f(i.fillna(0).to_numpy().astype(np.int64)).view(np.int64)
    return pd.Series(out) if known.all() else pd.Series(out).where(known).astype("Int64")


def _word(key: bytes):
    @F.pandas_udf("bigint")
    def word_of(i: pd.Series) -> pd.Series:
        return _map(i, lambda x: aes.words(x, key))

    return word_of


def prf_exponent(identifier: Column, key: bytes) -> Column:
    """F(id) as an exponent modulo P - 1: 64 uniform bits reduced, so the bias is 16 / 2**64."""
    @F.pandas_udf("bigint")
    def exponent(i: pd.Series) -> pd.Series:
        return _map(i, lambda x: aes.words(x, key) % np.uint64(P - 1))

    return exponent(identifier.cast("bigint"))


def precompute(spark: SparkSession, lo: int, hi: int, key: bytes) -> DataFrame:
    """Masks (id, mask) of ids lo..hi - 1, to be written or cached before they are needed."""
    return spark.range(lo, hi).select("id", prf(F.col("id"), key).alias("mask"))


class MaskCache:
    """Precomputed masks of a known id range: encryption and decryption look them up in place of evaluating the PRF."""

    def __init__(self, spark: SparkSession, lo: int, hi: int, key: bytes, limit: int = 1_000_000):
        if hi - lo > limit:
            raise ValueError("a mask cache is for small ranges; recompute beyond them")
        self.lo, self.hi = lo, hi
        self.masks = F.broadcast(precompute(spark, lo, hi, key).withColumnRenamed("id", "mask_id"))

    def attach(self, df: DataFrame, identifier: str, name: str = "mask") -> DataFrame:
        return df.join(self.masks, df[identifier] == F.col("mask_id"), "left").withColumnRenamed("mask", name).drop("mask_id")
