"""Hash positions of paths that Spark and any SQL engine with md5 agree on."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F


def md5_word(text: Column, word: int = 0) -> Column:
    """One of the 32-bit words of the md5 digest."""
    return F.conv(F.substring(F.md5(text), 8 * word + 1, 8), 16, 10).cast("bigint")


def md5_long(text: Column) -> Column:
    """The first 60 bits of the md5 digest."""
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("bigint")


def positions(path: Column, m: int, h: int, fast: bool = False) -> Column:
    """h positions below m by double hashing; fast: from one xxhash64 instead of md5."""
    a, c = (F.pmod(F.xxhash64(path), F.lit(1 << 31)), F.pmod(F.shiftrightunsigned(F.xxhash64(path), 32), F.lit(1 << 31))) if fast else (md5_word(path, 0), md5_word(path, 1))
    return F.transform(F.sequence(F.lit(0), F.lit(h - 1)), lambda i: F.pmod(a + i * c, F.lit(m)).cast("int"))


def python_positions(path: str, m: int, h: int) -> set[int]:
    """As positions, of one path in plain Python."""
    digest = hashlib.md5(path.encode()).hexdigest()
    return {(int(digest[:8], 16) + i * int(digest[8:16], 16)) % m for i in range(h)}


def fp_theory(n: Column, m: int, h: int) -> Column:
    """Expected share of false positives of a filter with n members."""
    return F.pow(1 - F.exp(-F.lit(float(h)) * n / m), F.lit(float(h)))
