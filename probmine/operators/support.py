"""Expected supports of items and itemsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources import model


def singleton_expsup(cells: DataFrame) -> DataFrame:
    """item, expsup: probabilities are summed on the map side first."""
    return cells.groupBy("item").agg(F.sum("p").alias("expsup"))


def occurrence_count(cells: DataFrame) -> DataFrame:
    """item, n: the naive count, right only where every p is 1."""
    return cells.groupBy("item").agg(F.count(F.lit(1)).alias("n"))


def compare_rankings(cells: DataFrame) -> DataFrame:
    """item, expsup, n and the ranks by each: counting occurrences can reverse the order."""
    from pyspark.sql import Window as W

    both = cells.groupBy("item").agg(F.sum("p").alias("expsup"), F.count(F.lit(1)).alias("n"))
    by = lambda c: F.row_number().over(W.orderBy(F.desc(c), "item"))
    return both.select("item", "expsup", "n", by("expsup").alias("rank_expsup"), by("n").alias("rank_count"))


def frequent_items(singles: DataFrame, minsup: float) -> DataFrame:
    return singles.where(F.col("expsup") >= F.lit(model.floor_of(minsup)))


def matches(cells: DataFrame, candidates: DataFrame) -> DataFrame:
    """tid, items_key, k and q: the probability of each candidate (items_key, items) in each transaction that has all its items."""
    wanted = candidates.select("items_key", F.size("items").alias("k"), F.explode("items").alias("item"))
    hits = cells.join(wanted, "item").groupBy("items_key", "k", "tid").agg(F.product("p").alias("q"), F.count(F.lit(1)).alias("n"))
    return hits.where("n = k").select("tid", "items_key", "k", "q")


def itemset_expsup(cells: DataFrame, candidates: DataFrame) -> DataFrame:
    """items_key, k, expsup: the sum over transactions of the product of the items' probabilities."""
    return matches(cells, candidates).groupBy("items_key", "k").agg(F.sum("q").alias("expsup"))


def variance(cells: DataFrame, candidates: DataFrame) -> DataFrame:
    """items_key, expsup and the variance of the support, the sum of q (1 - q)."""
    q = F.col("q")
    return matches(cells, candidates).groupBy("items_key").agg(F.sum(q).alias("expsup"), F.sum(q * (1 - q)).alias("variance"))


def pair_expsup(cells: DataFrame) -> DataFrame:
    """item_a < item_b and the pair's expected support, by a self join on the transaction."""
    a = cells.select("tid", F.col("item").alias("item_a"), F.col("p").alias("pa"))
    b = cells.select("tid", F.col("item").alias("item_b"), F.col("p").alias("pb"))
    return a.join(b, "tid").where("item_a < item_b").groupBy("item_a", "item_b").agg(F.sum(F.col("pa") * F.col("pb")).alias("expsup"))


def triple_expsup(cells: DataFrame) -> DataFrame:
    a, b, c = (cells.select("tid", F.col("item").alias(f"item_{x}"), F.col("p").alias(f"p{x}")) for x in "abc")
    joined = a.join(b, "tid").where("item_a < item_b").join(c, "tid").where("item_b < item_c")
    return joined.groupBy("item_a", "item_b", "item_c").agg(F.sum(F.col("pa") * F.col("pb") * F.col("pc")).alias("expsup"))
