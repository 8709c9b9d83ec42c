"""Uncertain transactions: schemas, thresholds, validation, duplicate policies, nested and cell form."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CELLS = "tid bigint, item string, p double"
PATTERNS = "items_key string, k int, expsup double"
#: Relative tolerance of threshold comparisons.
EPS = 1e-9
SEPARATOR = "|"


@dataclass(frozen=True)
class MinSup:
    """A support threshold, absolute or as a share of the transactions; comparisons include it."""

    absolute: float | None = None
    relative: float | None = None

    def __post_init__(self):
        if (self.absolute is None) == (self.relative is None):
            raise ValueError("give either an absolute or a relative threshold")

    def of(self, n_transactions: int) -> float:
        """The threshold as a support; a share of no transactions is one, which nothing reaches."""
        value = self.absolute if self.absolute is not None else self.relative * n_transactions if n_transactions else 1.0
        if value <= 0:
            raise ValueError("the threshold must be positive")
        return float(value)

    def resolve(self, cells: DataFrame) -> float:
        return self.of(count_transactions(cells) if self.relative is not None else 0)


def floor_of(minsup: float) -> float:
    """The least sum that counts as reaching the threshold."""
    return minsup - EPS * max(1.0, minsup)


def count_transactions(cells: DataFrame) -> int:
    return cells.agg(F.countDistinct("tid")).first()[0]


def validate(cells: DataFrame) -> DataFrame:
    """One row: cells, null items, and probabilities that are null, not a number, not positive, above one."""
    p = F.col("p")
    return cells.agg(
        F.count(F.lit(1)).alias("n_cells"),
        F.count_if(F.col("item").isNull()).alias("null_item"),
        F.count_if(p.isNull()).alias("null_p"),
        F.count_if(F.isnan(p)).alias("nan_p"),
        F.count_if(~F.isnan(p) & (p <= 0)).alias("nonpositive_p"),
        F.count_if(~F.isnan(p) & (p > 1)).alias("above_one_p"),
    )


def cleaned(cells: DataFrame, on_invalid: str = "error") -> DataFrame:
    """Cells with a tid, an item and 0 < p <= 1. Null and non-positive p are dropped; p > 1 or NaN is an error or dropped too."""
    p = F.col("p")
    bad = F.isnan(p) | (p > 1)
    kept = cells.where(F.col("tid").isNotNull() & F.col("item").isNotNull() & p.isNotNull())
    if on_invalid == "error":
        checked = F.when(bad, F.raise_error(F.concat(F.lit("probability out of range: "), p.cast("string")))).otherwise(p)
        kept = kept.withColumn("p", checked.cast("double"))
    elif on_invalid == "drop":
        kept = kept.where(~bad)
    else:
        raise ValueError(f"on_invalid is error or drop, not {on_invalid}")
    return kept.where("p > 0")


def dedupe(cells: DataFrame, policy: str = "max") -> DataFrame:
    """One cell for each (tid, item): the largest p, or the chance of at least one, or an error."""
    grouped = cells.groupBy("tid", "item")
    if policy == "max":
        return grouped.agg(F.max("p").alias("p"))
    if policy == "noisy_or":
        return grouped.agg((1 - F.product(1 - F.col("p"))).alias("p"))
    if policy == "error":
        once = F.when(F.count(F.lit(1)) > 1, F.raise_error(F.lit("an item repeats in a transaction"))).otherwise(F.max("p"))
        return grouped.agg(once.cast("double").alias("p"))
    raise ValueError(f"unknown policy {policy}")


def to_nested(cells: DataFrame) -> DataFrame:
    return cells.groupBy("tid").agg(F.array_sort(F.collect_list(F.struct("item", "p"))).alias("items"))


def to_cells(nested: DataFrame) -> DataFrame:
    return nested.select("tid", F.inline("items"))
