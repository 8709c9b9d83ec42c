"""Probability assigners for precise data."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def sixteenths(key: Column) -> Column:
    """1/16 to 16/16 by a key: sums and short products of such values are exact."""
    return (1 + key % 16).cast("double") / F.lit(16.0)


def uniform_hash(seed: int, *columns: str) -> Column:
    """In (0, 1], by a hash of the columns; the same under any partitioning."""
    return ((F.xxhash64(F.lit(seed), *columns).bitwiseAND(F.lit((1 << 52) - 1)) + 1).cast("double") / F.lit(float(1 << 52)))


def portable_draw(seed: int, *columns: str) -> Column:
    """In (0, 1], from the first eight hex digits of an MD5 digest, so that other engines can repeat it."""
    text = F.concat_ws("|", F.lit(str(seed)), *(F.col(c).cast("string") for c in columns))
    return (F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long") + 1).cast("double") / F.lit(4294967296.0)


def scaled(column: str, low: float, high: float) -> Column:
    """Linear from (low, high] to (0, 1]; outside values are clipped, the least to 1/16."""
    return F.greatest(F.lit(0.0625), F.least(F.lit(1.0), (F.col(column).cast("double") - low) / (high - low)))


def term_count(n: Column, full: int = 4) -> Column:
    """A count of `full` or more is certain."""
    return F.least(F.lit(full), n).cast("double") / F.lit(float(full))


def constant(value: float) -> Column:
    return F.lit(float(value))


def level(p: Column, steps: int = 16) -> Column:
    return F.ceil(p * steps).cast("int")
