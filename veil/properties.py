"""Property-preserving schemes: Det shows equality, Ord shows order, Search shows which rows hold a word asked for.

That is what they leak, on purpose: choose them only for columns whose operations need it. Each can be replaced.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from veil import aes
from veil.prf import word


def det(value: Column, key: bytes) -> Column:
    """Equal values, equal ciphertexts: AES over the value's text, ECB. Each distinct value of a batch is encrypted once."""
    @F.pandas_udf("binary")
    def encrypted(v: pd.Series) -> pd.Series:
        code, distinct = pd.factorize(v)
        made = np.array([*aes.encrypt_texts([x.encode() for x in distinct], key), None], object)
        return pd.Series(made[code])

    return encrypted(value.cast("string"))


def det_native(value: Column, key: bytes) -> Column:
    """The same by Spark's own aes_encrypt; it may stand inside a lambda."""
    return F.aes_encrypt(value.cast("string").cast("binary"), F.lit(key), F.lit("ECB"), F.lit("PKCS"))


def undet(value: Column, key: bytes, kind: str) -> Column:
    return F.aes_decrypt(value, F.lit(key), F.lit("ECB"), F.lit("PKCS")).cast("string").cast(kind)


def order(value: Column, key: bytes, bits: int) -> Column:
    """Integers in [0, 2**bits), bits <= 29, to BIGINT, strictly increasing.

    A range of 2**(2 bits + 2) is split for each bit of the value at a keyed place between a quarter and three quarters of it, so
    no state is kept and equal values get equal codes.
    """
    if not 1 <= bits <= 29:
        raise ValueError("1 to 29 bits")
    value = value.cast("bigint")
    start = F.struct(F.lit(0).cast("bigint").alias("lo"), F.lit(1 << 2 * bits + 2).cast("bigint").alias("size"), F.lit(1).cast("bigint").alias("prefix"))

    def step(acc: Column, i: Column) -> Column:
        bit = F.floor(value / F.pow(F.lit(2.0), F.lit(bits - 1) - i)).cast("bigint") % 2
        return _child(acc, _left(acc, key), bit)

    inside = (value >= 0) & (value < 1 << bits)
    code = F.aggregate(F.sequence(F.lit(0), F.lit(bits - 1)), start, step, lambda acc: acc["lo"])
    return F.when(value.isNull(), F.lit(None).cast("bigint")).when(inside, code).otherwise(F.raise_error(F.concat(F.lit("outside the order domain: "), value.cast("string"))))


def unorder(code: Column, key: bytes, bits: int) -> Column:
    """The value of a code, by the same descent."""
    start = F.struct(F.lit(0).cast("bigint").alias("lo"), F.lit(1 << 2 * bits + 2).cast("bigint").alias("size"), F.lit(1).cast("bigint").alias("prefix"))

    def step(acc: Column, i: Column) -> Column:
        left = _left(acc, key)
        bit = (code >= acc["lo"] + left).cast("bigint")
        return _child(acc, left, bit)

    out = F.aggregate(F.sequence(F.lit(0), F.lit(bits - 1)), start, step, lambda acc: acc["prefix"] - (1 << bits))
    return F.when(code.isNotNull(), out)


def _left(acc: Column, key: bytes) -> Column:
    """The size of the left part of a range."""
    coin = word(F.aes_encrypt(acc["prefix"].cast("string").cast("binary"), F.lit(key), F.lit("ECB"), F.lit("PKCS")), 1, 2)
    return F.shiftright(acc["size"], 2) + F.shiftright(F.shiftright(acc["size"], 1), 10) * coin.bitwiseAND(F.lit(1023))


def _child(acc: Column, left: Column, bit: Column) -> Column:
    return F.struct(
        F.when(bit == 1, acc["lo"] + left).otherwise(acc["lo"]).alias("lo"),
        F.when(bit == 1, acc["size"] - left).otherwise(left).alias("size"),
        (acc["prefix"] * 2 + bit).alias("prefix"),
    )


def words(text: Column) -> Column:
    """Lower-cased words between single spaces."""
    return F.split(F.lower(text), " ")


def trapdoor(w: Column, key: bytes) -> Column:
    """What the client sends to have one word searched: the word's own key."""
    return det_native(w, key)


def search(text: Column, row: Column, key: bytes) -> Column:
    """Tokens (salt, tag) of the distinct words: the tag is a hash keyed by the word over a salt that no other row has."""
    distinct = F.array_distinct(words(text))
    salt = lambda i: F.concat(row.cast("string"), F.lit("/"), i.cast("string")).cast("binary")
    made = F.transform(distinct, lambda w, i: F.struct(salt(i).alias("salt"), tag(det_native(w, key), salt(i)).alias("tag")))
    return F.when(text.isNotNull(), made)


def tag(word_key: Column, salt: Column) -> Column:
    return F.substring(F.unhex(F.sha2(F.concat(word_key, salt), 256)), 1, 8)


def matches(tokens: Column, word_key: Column) -> Column:
    return F.exists(tokens, lambda t: t["tag"] == tag(word_key, t["salt"]))
