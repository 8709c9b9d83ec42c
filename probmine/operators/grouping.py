"""Ranks of frequent items and their groups."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.shared import stored
from .scheduling import worth_parallel

#: Frequent items up to which their list is broadcast; beyond it the joins shuffle and ranks are counted by ranges.
BROADCAST_ITEMS = 1_000_000
#: Prefix cells that one mining task should hold.
GROUP_CELLS = 2_000_000
#: Ranks whose costs are summed by one task; as a rank is an int there are at most 32,768 stretches.
STRETCH = 1 << 16


def rank_items(frequent: DataFrame, order: list[str] | None = None, n_items: int = 0) -> DataFrame:
    """Adds rank from 0: by descending expected support, ties by item, or in a given order.

    Up to BROADCAST_ITEMS items one task ranks them. More are dealt out in ranges of the order, and a range's
    ranks start behind the number of items in the ranges ahead.
    """
    if order is not None:
        known = F.array(*map(F.lit, order))
        return frequent.withColumn("rank", (F.array_position(known, F.col("item")) - 1).cast("int"))
    by = [F.desc("expsup"), F.asc("item")]
    if n_items <= BROADCAST_ITEMS:
        return frequent.withColumn("rank", (F.row_number().over(W.orderBy(*by)) - 1).cast("int"))
    ranges = max(2, -(-n_items // BROADCAST_ITEMS))
    dealt = stored(frequent.repartitionByRange(ranges, *by).withColumn("range", F.spark_partition_id()), "ranges")
    counts = dealt.groupBy("range").agg(F.count(F.lit(1)).alias("n"))  # a row for each million items
    ahead = counts.select("range", F.coalesce(F.sum("n").over(_before("range")), F.lit(0)).alias("ahead"))
    within = F.row_number().over(W.partitionBy("range").orderBy(*by)) - 1
    ranked = dealt.withColumn("within", within).join(F.broadcast(ahead), "range")
    return ranked.withColumn("rank", (F.col("ahead") + F.col("within")).cast("int")).drop("range", "within", "ahead")


def _before(column: str):
    return W.orderBy(column).rowsBetween(W.unboundedPreceding, -1)


def auto_groups(spark: SparkSession, n_items: int, cells: int = 0, group_budget_cells: int = GROUP_CELLS) -> int:
    """Groups for a cluster: one per core, more if a group's cells would pass the budget, never more than items.

    A short run gets one group, as starting several tasks would take longer than mining.
    """
    if cells and not worth_parallel(cells):
        return 1
    need = -(-cells // group_budget_cells) if cells else 1
    return max(1, min(n_items, max(spark.sparkContext.defaultParallelism, need)))


def _stretch_of(n_items: int, n_groups: int) -> Column:
    """Group from 1 of a rank when n_items ranks are cut into stretches whose lengths differ by one at most, long ones first."""
    size, longer = divmod(n_items, n_groups)
    border = longer * (size + 1)
    behind = F.floor((F.col("rank") - border) / max(1, size)) + longer
    return F.when(F.col("rank") < border, F.floor(F.col("rank") / (size + 1))).otherwise(behind) + 1


def assign_groups(ranked: DataFrame, n_groups: int, how: str = "contiguous", n_items: int | None = None) -> DataFrame:
    """Adds group_id from 1.

    contiguous: equal stretches of ranks, by arithmetic where the ranks are 0 to n_items - 1, else by ntile in one
    task. round_robin: rank modulo n. balanced: stretches with about equal estimated cells, an item of rank r
    costing its support times r + 1 prefix cells.
    """
    if how == "contiguous":
        group = F.ntile(n_groups).over(W.orderBy("rank")) if n_items is None else _stretch_of(n_items, n_groups)
    elif how == "round_robin":
        group = F.pmod(F.col("rank"), F.lit(n_groups)) + 1
    elif how == "balanced":
        costed = ranked.withColumn("cost", F.col("expsup") * (F.col("rank") + 1)).withColumn("stretch", F.floor(F.col("rank") / STRETCH))
        sums = costed.groupBy("stretch").agg(F.sum("cost").alias("cost"))
        sums = sums.select("stretch", F.coalesce(F.sum("cost").over(_before("stretch")), F.lit(0.0)).alias("ahead"), F.sum("cost").over(W.partitionBy()).alias("total"))
        upto = F.sum("cost").over(W.partitionBy("stretch").orderBy("rank").rowsBetween(W.unboundedPreceding, 0))
        ranked = costed.withColumn("upto", upto).join(F.broadcast(sums), "stretch")
        group = F.least(F.lit(n_groups), F.ceil((F.col("ahead") + F.col("upto")) / F.col("total") * n_groups))
    else:
        raise ValueError(f"unknown grouping {how}")
    return ranked.withColumn("group_id", group.cast("int")).drop("cost", "stretch", "ahead", "upto", "total")


def reverse_map(groups: DataFrame, n_items: int) -> DataFrame:
    """The item to rank and group lookup; in every executor's memory while its size allows."""
    lookup = groups.select("item", "rank", "group_id")
    return F.broadcast(lookup) if n_items <= BROADCAST_ITEMS else lookup.hint("merge")
