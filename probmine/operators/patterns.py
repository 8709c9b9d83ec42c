"""Operators on mined patterns (items_key, k, expsup)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources import model
from . import support


def with_items(patterns: DataFrame) -> DataFrame:
    return patterns.withColumn("items", F.split("items_key", r"\|"))


def _key(items):
    return F.array_join(items, model.SEPARATOR)


def one_smaller(patterns: DataFrame) -> DataFrame:
    """items_key, subset_key, left_out, expsup: each pattern with its subsets of one item less."""
    p = with_items(patterns).where("k > 1")
    return p.select("items_key", "expsup", F.explode("items").alias("left_out"), "items").select(
        "items_key", "expsup", "left_out", _key(F.filter("items", lambda x: x != F.col("left_out"))).alias("subset_key")
    )


def closed(patterns: DataFrame) -> DataFrame:
    """Patterns of which no frequent superset has the same expected support: one more item suffices, as supports only fall."""
    above = one_smaller(patterns).select(F.col("subset_key").alias("items_key"), F.col("expsup").alias("above"))
    best = above.groupBy("items_key").agg(F.max("above").alias("above"))
    return patterns.join(best, "items_key", "left").where("above is null or above < expsup").select("items_key", "k", "expsup")


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns without a frequent superset."""
    return patterns.join(one_smaller(patterns).select(F.col("subset_key").alias("items_key")), "items_key", "left_anti")


def rules(patterns: DataFrame, minconf: float) -> DataFrame:
    """antecedent, consequent (one item), expsup, confidence and lift: expected supports' quotients."""
    whole = one_smaller(patterns)
    base = patterns.select(F.col("items_key").alias("subset_key"), F.col("expsup").alias("of_antecedent"))
    single = patterns.where("k = 1").select(F.col("items_key").alias("left_out"), F.col("expsup").alias("of_consequent"))
    joined = whole.join(base, "subset_key").join(single, "left_out")
    confidence = F.col("expsup") / F.col("of_antecedent")
    return joined.select(F.col("subset_key").alias("antecedent"), F.col("left_out").alias("consequent"), "expsup", confidence.alias("confidence"), (confidence / F.col("of_consequent")).alias("lift")).where(F.col("confidence") >= minconf)


def top_patterns(patterns: DataFrame, n: int) -> DataFrame:
    return patterns.orderBy(F.desc("expsup"), "k", "items_key").limit(n)


def top_per_length(patterns: DataFrame, n: int) -> DataFrame:
    place = F.row_number().over(W.partitionBy("k").orderBy(F.desc("expsup"), "items_key"))
    return patterns.withColumn("place", place).where(F.col("place") <= n)


def compare(a: DataFrame, b: DataFrame, how: str) -> DataFrame:
    """Keys of two results: union, intersect, or except (in a only)."""
    a, b = a.select("items_key"), b.select("items_key")
    return {"union": lambda: a.union(b).distinct(), "intersect": lambda: a.intersect(b), "except": lambda: a.exceptAll(b)}[how]()


def side_by_side(a: DataFrame, b: DataFrame) -> DataFrame:
    """Full outer join of two results."""
    return a.select("items_key", F.col("expsup").alias("expsup_a")).join(b.select("items_key", F.col("expsup").alias("expsup_b")), "items_key", "full")


def match(cells: DataFrame, patterns: DataFrame, least: float) -> DataFrame:
    """tid, items_key, q: transactions that have a pattern with probability of at least `least`."""
    return support.matches(cells, with_items(patterns)).where(F.col("q") >= least).select("tid", "items_key", "q")


def where(patterns: DataFrame, include: list[str] | None = None, exclude: list[str] | None = None, min_len: int = 1, max_len: int = 0) -> DataFrame:
    """Patterns that have all items of include, none of exclude, and a length in range."""
    p = with_items(patterns).where(F.col("k") >= min_len)
    for item in include or ():
        p = p.where(F.array_contains("items", item))
    if exclude:
        p = p.where(~F.arrays_overlap("items", F.array(*map(F.lit, exclude))))
    return (p.where(F.col("k") <= max_len) if max_len else p).drop("items")
