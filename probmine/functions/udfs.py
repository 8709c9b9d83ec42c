"""Pandas UDFs and UDTFs for SQL users, each with a built-in twin elsewhere."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def expsup_udf(items: pd.Series, probabilities: pd.Series, pattern: pd.Series) -> pd.Series:
    """Probability of a pattern in a transaction given as two arrays."""
    out = []
    for names, ps, wanted in zip(items, probabilities, pattern):
        have = dict(zip(names, ps))
        q = 1.0
        for item in wanted:
            q *= have.get(item, 0.0)
        out.append(q)
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def pattern_probability(p: pd.Series) -> float:
    """Grouped aggregate: product of a transaction's probabilities."""
    return float(p.prod())


@F.udtf(returnType="group_id int, length int")
class PrefixLengths:
    """Of an array of group ids: each group and the length of the prefix it needs."""

    def eval(self, gids: list):
        last = {}
        for i, g in enumerate(gids or []):
            last[g] = i + 1
        yield from last.items()


@F.udtf(returnType="items_key string, q double")
class SubPatterns:
    """Of arrays of items and probabilities: every sub-pattern of at most max_len items with its probability."""

    def eval(self, items: list, ps: list, max_len: int):
        pairs = sorted(zip(items or [], ps or []))
        for k in range(1, max_len + 1):
            for chosen in combinations(pairs, k):
                q = 1.0
                for _, p in chosen:
                    q *= p
                yield "|".join(i for i, _ in chosen), q


def probability_of(items, pattern):
    """Built-in twin of expsup_udf: items as (item, p) structs."""
    lookup = F.map_from_entries(items)
    return F.aggregate(pattern, F.lit(1.0), lambda q, x: q * F.coalesce(F.try_element_at(lookup, x), F.lit(0.0)))


def register(spark: SparkSession) -> None:
    """SQL names: expsup_of, pattern_probability, prefix_lengths, sub_patterns."""
    spark.udf.register("expsup_of", expsup_udf)
    spark.udf.register("pattern_probability", pattern_probability)
    spark.udtf.register("prefix_lengths", PrefixLengths)
    spark.udtf.register("sub_patterns", SubPatterns)


def create_pattern_view(spark: SparkSession, name: str, cells_view: str, **options) -> None:
    """A temporary view of the patterns mined from another view of cells; options are those of the miner."""
    from ..operators.miner import GroupTreeMiner

    GroupTreeMiner(**options).mine(spark.table(cells_view)).createOrReplaceTempView(name)
