"""Level-wise candidate generation with expected supports: a baseline that shares no code with the trees."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shared import stored
from ..sources import model
from . import support, verify


def candidates(frequent: DataFrame) -> DataFrame:
    """items_key, items: joins of two frequent sets that agree but for their last item, all of whose subsets are frequent."""
    head = F.slice("items", F.lit(1), F.size("items") - 1)
    a = frequent.select(head.alias("head"), F.element_at("items", -1).alias("x"))
    b = a.select("head", F.col("x").alias("y"))
    joined = a.join(b, "head").where("x < y").select(F.concat("head", F.array("x", "y")).alias("items"))
    size = F.size("items")
    subset = F.transform(F.sequence(F.lit(1), size), lambda i: F.concat(F.slice("items", F.lit(1), i - 1), F.slice("items", i + 1, size)))
    each = joined.select("items", F.explode(subset).alias("part"))
    known = frequent.select(F.col("items").alias("part"))
    whole = each.join(known, "part", "left_semi").groupBy("items").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == F.size("items"))
    return whole.select(F.array_join("items", model.SEPARATOR).alias("items_key"), "items")


def mine(cells: DataFrame, minsup: model.MinSup, max_len: int = 0) -> DataFrame:
    """items_key, k, expsup; one pass over the cells for each length."""
    least = minsup.resolve(cells)
    floor = F.lit(model.floor_of(least))
    singles = stored(support.frequent_items(support.singleton_expsup(cells), least).select(F.col("item").alias("items_key"), F.lit(1).alias("k"), "expsup", F.array("item").alias("items")), "level")
    kept = stored(cells.join(singles.select(F.col("items_key").alias("item")), "item", "left_semi"), "cells")
    level, found, k = singles, [singles], 1
    while not max_len or k < max_len:
        wanted = stored(candidates(level), "wanted")
        if wanted.isEmpty():
            break
        exact = verify.expsup(kept, wanted).where(F.col("expsup") >= floor)
        level = stored(exact.join(wanted, "items_key").select("items_key", "k", "expsup", "items"), "level")
        if level.isEmpty():
            break
        found.append(level)
        k += 1
    out = found[0]
    for part in found[1:]:
        out = out.unionByName(part)
    return out.select("items_key", "k", "expsup")
