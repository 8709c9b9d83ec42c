"""Connected components of an edge table, by alternating large-star and small-star rounds.

Each round links nodes to the smallest neighbour seen; rounds grow with the logarithm of the longest
chain. Edges stay in the cluster: each round is written to the shared folder, and only a count and a
checksum come to the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import corpus


def _signature(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())


def stars(edges: DataFrame) -> DataFrame:
    """(u, v) for every node u of the edges (columns u, v) that isn't the smallest of its component; v is the smallest."""
    now = corpus.stored(edges.where("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    before = _signature(now)
    while before[0]:
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = corpus.stored(large, "edges")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        now = corpus.stored(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct(), "edges")
        after = _signature(now)
        if after == before:
            break
        before = after
    return now
