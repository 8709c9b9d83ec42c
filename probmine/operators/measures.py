"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import planner
from . import emission, miner


def timed(run: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds of a whole job and its rows."""
    began = time.perf_counter()
    n = run().count()
    return time.perf_counter() - began, n


def speedup(one: float, many: float) -> float:
    return one / many


def efficiency(one: float, many: float, n: int) -> float:
    return one / many / n


def same_patterns(a: DataFrame, b: DataFrame) -> bool:
    """Neither result has a pattern that the other lacks, or another support of it (to nine digits after the point)."""
    a, b = (x.select("items_key", F.round("expsup", 9).alias("expsup")) for x in (a, b))
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def set_quality(found: DataFrame, exact: DataFrame) -> DataFrame:
    """One row: true and false positives, misses, precision, recall, F1, Jaccard."""
    both = found.select("items_key", F.lit(1).alias("f")).join(exact.select("items_key", F.lit(1).alias("e")), "items_key", "full")
    n = both.agg(F.count_if(F.col("f").isNotNull() & F.col("e").isNotNull()).alias("tp"), F.count_if(F.col("e").isNull()).alias("fp"), F.count_if(F.col("f").isNull()).alias("fn"))
    tp, fp, fn = (F.col(c).cast("double") for c in ("tp", "fp", "fn"))
    share = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(1.0))
    return n.select("tp", "fp", "fn", share(tp, tp + fp).alias("precision"), share(tp, tp + fn).alias("recall"), share(2 * tp, 2 * tp + fp + fn).alias("f1"), share(tp, tp + fp + fn).alias("jaccard"))


def support_error(found: DataFrame, exact: DataFrame, n_transactions: int) -> DataFrame:
    """One row over patterns of both: mean and largest relative error, mean and largest absolute error by N."""
    both = found.select("items_key", F.col("expsup").alias("a")).join(exact.select("items_key", F.col("expsup").alias("b")), "items_key")
    off = F.abs(F.col("a") - F.col("b"))
    return both.agg(
        F.count(F.lit(1)).alias("n"),
        F.avg(off / F.col("b")).alias("mean_relative"),
        F.max(off / F.col("b")).alias("max_relative"),
        F.avg(off / n_transactions).alias("mean_by_n"),
        F.max(off / n_transactions).alias("max_by_n"),
    )


def tree_stats(e: miner.Encoded) -> DataFrame:
    """Prefixes, cells and tree nodes of each group, with and without probabilities, and cells per node.

    A node is a distinct prefix of a group's paths, so nodes are counted without building a tree.
    """
    prefixes = emission.group_prefixes(e.paths)
    cells = prefixes.select("group_id", "path", F.explode(F.sequence(F.lit(1), F.size("path"))).alias("n"))
    uncertain = F.slice("path", F.lit(1), F.col("n"))
    precise = F.transform(uncertain, lambda c: c["rank"])
    hashed = cells.select("group_id", F.xxhash64(uncertain).alias("u"), F.xxhash64(precise).alias("c"))
    return hashed.groupBy("group_id").agg(F.count(F.lit(1)).alias("cells"), F.countDistinct("u").alias("uncertain_nodes"), F.countDistinct("c").alias("precise_nodes"))


def emission_stats(e: miner.Encoded) -> DataFrame:
    """One row: kept cells, emitted prefix cells, their quotient, prefixes before and after merging."""
    kept = e.paths.agg(F.sum(F.size("path")).cast("bigint").alias("kept_cells"))
    sizes = planner.group_sizes(e.paths).agg(F.sum("cells").cast("bigint").alias("emitted_cells"), F.sum("prefixes").cast("bigint").alias("prefixes"))
    merged = emission.compress(emission.group_prefixes(e.paths)).agg(F.count(F.lit(1)).alias("distinct_prefixes"))
    row = kept.crossJoin(sizes).crossJoin(merged)  # three single rows
    return row.select("*", (F.col("emitted_cells") / F.col("kept_cells")).alias("replication"))


def scans(sampled: bool = False, verified: bool = False) -> int:
    """Passes over the input: supports and prefixes, and one more to verify a sample's candidates."""
    return 2 + (sampled and verified)


def pattern_profile(patterns: DataFrame) -> DataFrame:
    """Patterns of each length."""
    return patterns.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.max("expsup").alias("max_expsup"))


def balance(loads: list[float]) -> float:
    """Largest load by the mean load."""
    return max(loads) * len(loads) / sum(loads) if loads and sum(loads) else 1.0
