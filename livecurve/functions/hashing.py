"""Key hashes of ``WIDTH`` bits, sampling factors, and the register and rank a sketch derives from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WIDTH = 60
FACTORS = 1 << 24


def key_hash(key: Column, fn: str = "md5_60") -> Column:
    """``xxhash64`` is the fast choice, ``md5_60`` one that other engines compute alike."""
    if fn == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(key), 64 - WIDTH)
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 15), 16, 10).cast("long")


def factor(h: Column) -> Column:
    """Bits 20 to 43: apart from the sketch's register (top bits) and the lifetime mix (h mod 100)."""
    return F.pmod(F.shiftright(h, 20), F.lit(FACTORS)).cast("int")


def register(h: Column, b: int) -> Column:
    return F.shiftright(h, WIDTH - b).cast("int")


def rank(h: Column, b: int) -> Column:
    """Leading zeros of the bits after the register, plus one."""
    rest = h.bitwiseAND(F.lit((1 << (WIDTH - b)) - 1))
    return F.when(rest == 0, F.lit(WIDTH - b + 1)).otherwise(F.lit(WIDTH - b + 1) - F.length(F.bin(rest))).cast("int")


def with_hash(df: DataFrame, fn: str = "md5_60") -> DataFrame:
    return df.withColumn("h", key_hash(F.col("key"), fn)).withColumn("factor", factor(F.col("h")))
