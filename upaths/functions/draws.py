"""Repeatable draws: the same numbers in every engine, from md5 of a key text; and fast ones for scale."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Sum of twelve 16-bit words at its mean, and one unit of the standard normal in those words (fixed values).
CENTRE, ONE = 393_216, 65_536


def word(key: Column, i: int) -> Column:
    """The i-th 16-bit word of md5(key | round), eight words a round."""
    digest = F.md5(F.concat(key, F.lit(f"|{i // 8}")))
    return F.conv(F.substring(digest, 1 + 4 * (i % 8), 4), 16, 10).cast("long")


def uniform(key: Column) -> Column:
    """In [0, 1), from the first 32 bits of md5(key)."""
    return F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long") / float(2**32)


def fast_uniform(*key: Column) -> Column:
    """In [0, 1), from xxhash64: cheaper than md5, known to Spark only."""
    return F.pmod(F.xxhash64(*key), F.lit(1 << 52)) / float(1 << 52)


def normal(key: Column) -> Column:
    """A near-normal whole number with deviation ONE: twelve words added up, less their mean."""
    total = word(key, 0)
    for i in range(1, 12):
        total = total + word(key, i)
    return total - CENTRE


def sql_uniform(key: str) -> str:
    return f"(CAST(('0x' || substr(md5({key}), 1, 8)) AS BIGINT) / 4294967296.0)"


def sql_normal(key: str) -> str:
    words = [f"CAST(('0x' || substr(md5({key} || '|{i // 8}'), {1 + 4 * (i % 8)}, 4)) AS BIGINT)" for i in range(12)]
    return "(" + " + ".join(words) + f" - {CENTRE})"
