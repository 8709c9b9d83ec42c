"""Precise baselines and the possible-world oracle."""

from __future__ import annotations

from itertools import combinations, product

from pyspark.sql import DataFrame

from ..sources import model
from . import levelwise, sampling
from .support import occurrence_count

#: Uncertain cells up to which all worlds are enumerated.
MOST_UNCERTAIN = 20


def precise_growth(cells: DataFrame, minsup: model.MinSup) -> DataFrame:
    """Library pattern growth on the items alone, probabilities aside."""
    least = minsup.resolve(cells)
    return sampling.mine_world_builtin(cells.select("tid", "item"), least, 0)


def precise_levelwise(cells: DataFrame, minsup: model.MinSup, max_len: int = 0) -> DataFrame:
    from pyspark.sql import functions as F

    return levelwise.mine(cells.withColumn("p", F.lit(1.0)), minsup, max_len)


def naive_singletons(cells: DataFrame, minsup: float) -> DataFrame:
    """The wrong answer of counting occurrences of uncertain items."""
    return occurrence_count(cells).where(f"n >= {minsup}")


def enumerate_worlds(cells: list[tuple[int, str, float]], max_len: int = 0) -> dict[tuple[str, ...], float]:
    """Expected support of every itemset by summing over all possible worlds; for tests on tiny inputs."""
    uncertain = [(t, i, p) for t, i, p in cells if p < 1]
    if len(uncertain) > MOST_UNCERTAIN:
        raise ValueError("too many uncertain cells to enumerate")
    sure = [(t, i) for t, i, p in cells if p >= 1]
    found: dict[tuple[str, ...], float] = {}
    for kept in product((True, False), repeat=len(uncertain)):
        chance = 1.0
        world: dict[int, set[str]] = {}
        for (t, i, p), keep in zip(uncertain, kept):
            chance *= p if keep else 1 - p
            if keep:
                world.setdefault(t, set()).add(i)
        for t, i in sure:
            world.setdefault(t, set()).add(i)
        for items in world.values():
            names = sorted(items)
            for k in range(1, (max_len or len(names)) + 1):
                for s in combinations(names, k):
                    found[s] = found.get(s, 0.0) + chance
    return found
