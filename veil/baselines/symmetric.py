"""The two symmetric baselines: AddOnly (one id list, additions alone) and Concat (every operand appended)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil import masksum
from veil.arith import sum64
from veil.ciphertext import net_rows


class AddOnly:
    """MaskSum without a negative list and without telescoping: what can't be expressed raises."""

    encrypt = staticmethod(lambda m, identifier, key: masksum.encrypt(m, identifier, key, telescope=False))
    add = staticmethod(masksum.add)

    @staticmethod
    def total(df: DataFrame, keys: list[str], name: str):
        return df.groupBy(*keys).agg(sum64(F.col(name)["v"]).alias("v")), net_rows(df, keys, name)

    @staticmethod
    def _no(*_):
        raise NotImplementedError("AddOnly adds ciphertexts and nothing else")

    add_plain = scale = neg = sub = _no


class Concat:
    """AES-CBC of each value; an operation appends operator and operand; a sum is the list of everything summed."""

    @staticmethod
    def encrypt(m: Column, key: bytes) -> Column:
        return F.aes_encrypt(m.cast("string").cast("binary"), F.lit(key), F.lit("CBC"), F.lit("PKCS"))

    @staticmethod
    def apply(c: Column, op: str, operand: Column) -> Column:
        return F.concat(c, F.lit(op).cast("binary"), operand)

    @staticmethod
    def total(df: DataFrame, keys: list[str], name: str) -> DataFrame:
        """As unbounded as the baseline is: for comparisons only."""
        return df.groupBy(*keys).agg(F.collect_list(name).alias(name))

    @staticmethod
    def decrypt_sum(totals: DataFrame, keys: list[str], name: str, key: bytes) -> DataFrame:
        each = totals.select(*keys, F.explode(name).alias("c"))
        plain = F.aes_decrypt("c", F.lit(key), F.lit("CBC"), F.lit("PKCS")).cast("string").cast("bigint")
        return each.groupBy(*keys).agg(F.sum(plain).alias(name))


