"""Level-synchronous growth in DataFrame operators: no task ever holds a group.

A level's frontier has rows (suffix, path, w): the conditional database of each frequent suffix as weighted
prefix paths. Local supports are one aggregation; the next frontier keeps locally frequent items only, cuts
each path before the item that joins the suffix, and merges equal paths. One shuffle by suffix for supports,
one for merging; each level is written to the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.shared import stored
from ..sources import model

_EMPTY = "ranks array<int>, expsup double"


def _split(rows: DataFrame, suffix) -> DataFrame:
    """Each item of a path joins the suffix; what precedes it stays as the path."""
    at = rows.select("*", F.posexplode("path").alias("pos", "cell"))
    new = at.select(suffix.alias("suffix"), F.slice("path", F.lit(1), F.col("pos")).alias("path"), (F.col("w") * F.col("cell.p")).alias("w"))
    return new.where(F.size("path") > 0)


def _merged(rows: DataFrame) -> DataFrame:
    return rows.groupBy("suffix", "path").agg(F.sum("w").alias("w"))


def local_supports(frontier: DataFrame, floor: float) -> DataFrame:
    """suffix, rank, expsup of the locally frequent items: sums of weights, without building any projection."""
    cells = frontier.select("suffix", "w", F.inline("path"))
    return cells.groupBy("suffix", "rank").agg(F.sum(F.col("w") * F.col("p")).alias("expsup")).where(F.col("expsup") >= F.lit(floor))


def pair_prepass(paths: DataFrame, floor: float) -> DataFrame:
    """rank_x, rank_y, expsup of frequent pairs (y before x), from sums combined on the map side."""
    bare = F.transform("path", lambda c: F.struct(c["rank"].alias("rank"), c["p"].alias("p")))
    at = paths.select(bare.alias("path")).select("path", F.posexplode("path").alias("pos", "x"))
    pairs = at.select(F.col("x.rank").alias("rank_x"), F.col("x.p").alias("px"), F.inline(F.slice("path", F.lit(1), F.col("pos"))).alias("rank_y", "py"))
    return pairs.groupBy("rank_x", "rank_y").agg(F.sum(F.col("px") * F.col("py")).alias("expsup")).where(F.col("expsup") >= F.lit(floor))


def grow(paths: DataFrame, minsup: float, max_len: int = 0, wave_items: int | None = None) -> DataFrame:
    """ranks, expsup of the patterns of two or more items.

    The pair pre-pass gives the first level, and only items that pair frequently with the suffix leave for the
    shuffle. wave_items: last items of so many ranks at a time, so that a part of the prefixes is on disk at once.
    """
    spark = paths.sparkSession
    floor = model.floor_of(minsup)
    pairs = stored(pair_prepass(paths, floor), "pairs")
    out = [pairs.select(F.array("rank_y", "rank_x").alias("ranks"), "expsup")]
    highest = pairs.agg(F.max("rank_x")).first()[0]
    if highest is None or max_len == 2:
        return out[0]
    step = wave_items or highest + 1
    for low in range(0, highest + 1, step):
        wave = pairs.where((F.col("rank_x") >= low) & (F.col("rank_x") < low + step))
        out += _levels(paths, wave, floor, max_len)
    found = out[0]
    for level in out[1:]:
        found = found.unionByName(level)
    return found


def _levels(paths: DataFrame, pairs: DataFrame, floor: float, max_len: int) -> list[DataFrame]:
    partners = pairs.groupBy("rank_x").agg(F.collect_set("rank_y").alias("partners"))
    bare = F.transform("path", lambda c: F.struct(c["rank"].alias("rank"), c["p"].alias("p")))
    at = paths.select(bare.alias("path")).select("path", F.posexplode("path").alias("pos", "x"))
    first = at.join(partners, F.col("x.rank") == F.col("rank_x"))
    kept = F.filter(F.slice("path", F.lit(1), F.col("pos")), lambda c: F.array_contains(F.col("partners"), c["rank"]))
    rows = first.select(F.array("rank_x").alias("suffix"), kept.alias("path"), F.col("x.p").alias("w")).where(F.size("path") > 0)
    frontier = stored(_merged(rows), "frontier")
    known = pairs.select(F.array("rank_x").alias("suffix"), F.col("rank_y").alias("rank"))
    length, found = 2, []
    while True:
        lists = known.groupBy("suffix").agg(F.collect_set("rank").alias("local"))
        kept = frontier.join(lists, "suffix").select("suffix", F.filter("path", lambda c: F.array_contains(F.col("local"), c["rank"])).alias("path"), "w")
        following = _split(kept, F.concat(F.array(F.col("cell.rank")), F.col("suffix")))
        frontier = stored(_merged(following), "frontier")
        length += 1
        supports = stored(local_supports(frontier, floor), "supports")
        if supports.isEmpty():
            return found
        found.append(supports.select(F.concat(F.array("rank"), F.col("suffix")).alias("ranks"), "expsup"))
        if length == max_len:
            return found
        known = supports.select("suffix", "rank")
