"""Column functions shared by generators, operators and queries."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

HASH_RANGE = 1 << 32


def portable_hash(seed, key: Column) -> Column:
    """Whole number below 2^32 from md5 of 'seed:key': the same in Spark and DuckDB, whatever the partitioning."""
    text = F.concat_ws(":", F.lit(str(seed)) if not isinstance(seed, Column) else seed.cast("string"), key.cast("string"))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long")


def portable_pick(seed, key: Column, n: int) -> Column:
    """Uniform draw from 0 to n - 1."""
    return F.floor(portable_hash(seed, key) * n / HASH_RANGE).cast("long")


def digit(x: Column, base: int, place: int) -> Column:
    """Digit of a number in a base, place 0 being the last."""
    return F.floor(x / base**place).cast("long") % base
