"""Encoded transactions and the prefixes that each group needs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def encode(cells: DataFrame, lookup: DataFrame) -> DataFrame:
    """tid, path: frequent cells as (rank, p, group_id) in rank order."""
    kept = cells.join(lookup, "item").select("tid", "rank", "p", "group_id")
    return kept.groupBy("tid").agg(F.array_sort(F.collect_list(F.struct("rank", "p", "group_id"))).alias("path"))


def group_ids(path="path"):
    """The group of each item of a path."""
    return F.transform(path, lambda c: c["group_id"])


def group_prefixes(paths: DataFrame) -> DataFrame:
    """group_id, path: the path up to the group's right-most item, for every group that occurs; (rank, p) cells."""
    spread = paths.select("path", group_ids().alias("gids")).select("path", "gids", F.explode(F.array_distinct("gids")).alias("group_id"))
    length = F.size("path") - F.array_position(F.reverse("gids"), F.col("group_id")).cast("int") + 1
    bare = F.transform(F.slice("path", F.lit(1), length), lambda c: F.struct(c["rank"].alias("rank"), c["p"].alias("p")))
    return spread.select("group_id", bare.alias("path"))


def compress(prefixes: DataFrame) -> DataFrame:
    """group_id, path, n: equal prefixes merge before and after the shuffle."""
    return prefixes.groupBy("group_id", "path").agg(F.count(F.lit(1)).alias("n"))
