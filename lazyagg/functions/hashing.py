"""Key hashes as columns, all in the unsigned 32-bit range (or 64-bit for large stores), kept as BIGINT."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MASK32 = 4294967295


def k32(x: Column) -> Column:
    """The first 32 bits of MD5: the one hash that other SQL engines compute alike."""
    return F.conv(F.substring(F.md5(x.cast("binary")), 1, 8), 16, 10).cast("bigint")


def hash32(x: Column, fn: str = "murmur3", bits: int = 32) -> Column:
    """murmur3 (Spark's own), md5 or the low half of xxhash64; fewer bits force collisions in tests."""
    if not 1 <= bits <= 32:
        raise ValueError("bits must be 1 to 32")
    if fn == "murmur3":
        h = F.hash(x).cast("bigint").bitwiseAND(F.lit(MASK32))
    elif fn == "md5":
        h = k32(x)
    elif fn == "xx64low":
        h = F.xxhash64(x).bitwiseAND(F.lit(MASK32))
    else:
        raise ValueError(f"unknown hash {fn}")
    return h if bits == 32 else h.bitwiseAND(F.lit((1 << bits) - 1))


def varint_size(x: Column) -> Column:
    """Bytes of a non-negative integer at seven bits a byte."""
    out = F.lit(1)
    for k in range(1, 10):
        out = F.when(x >= F.lit(1 << (7 * k)), k + 1).otherwise(out) if k < 9 else out
    return out.cast("bigint")


def hamming(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))
