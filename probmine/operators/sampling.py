"""Approximate mining by sampled possible worlds, and exact verification of candidates."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.probability import portable_draw, uniform_hash
from ..plans.shared import once, stored
from ..sources import model
from . import miner, verify, walk


def draw_worlds(cells: DataFrame, k: int = 2, seed: int = 1, rule: str = "keep_if_r_le_p", rng: str = "md5") -> DataFrame:
    """world, tid, item: a cell is in a world if its draw r, in (0, 1], is at most p.

    Draws are hashes of (seed, world, tid, item), so retries and other partitionings give the same worlds.
    rule="as_printed" keeps r >= p, which inverts the probabilities; it is there to show that. rng: md5, which
    other engines can repeat, xxhash64, or rand, which isn't stable.
    """
    spread = cells.withColumn("world", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
    draws = {"md5": lambda: portable_draw(seed, "world", "tid", "item"), "xxhash64": lambda: uniform_hash(seed, "world", "tid", "item"), "rand": lambda: 1 - F.rand(seed)}
    r = draws[rng]()
    keep = {"keep_if_r_le_p": r <= F.col("p"), "as_printed": r >= F.col("p")}[rule]
    return spread.where(keep).select("world", "tid", "item")


def draw_world(cells: DataFrame, world: int = 0, seed: int = 1, rule: str = "keep_if_r_le_p") -> DataFrame:
    r = portable_draw(seed, "world", "tid", "item")
    return cells.withColumn("world", F.lit(world)).where(r <= F.col("p") if rule == "keep_if_r_le_p" else r >= F.col("p")).select("world", "tid", "item")


def pooled(worlds: DataFrame) -> DataFrame:
    """The worlds as one precise database; a transaction of each world is one of its own."""
    return worlds.select(F.xxhash64("world", "tid").alias("tid"), "item", F.lit(1.0).alias("p"))


def mine_world_builtin(world: DataFrame, minsup: float, n_transactions: int) -> DataFrame:
    """Spark's own precise pattern growth on one world (tid, item)."""
    from pyspark.ml.fpm import FPGrowth

    baskets = world.groupBy("tid").agg(F.collect_set("item").alias("items"))
    present = max(1, baskets.count())
    # the library's threshold is a share of the rows it sees
    fitted = FPGrowth(itemsCol="items", minSupport=min(1.0, minsup / present), minConfidence=1.0).fit(baskets)
    found = fitted.freqItemsets.where(F.col("freq") >= F.lit(model.floor_of(minsup)))
    return found.select(F.array_join(F.array_sort("items"), model.SEPARATOR).alias("items_key"), F.size("items").alias("k"), F.col("freq").cast("double").alias("expsup"))


def exact_filter(candidates: DataFrame, cells: DataFrame, minsup: float) -> DataFrame:
    """The third scan: exact expected support of every candidate, those below the threshold dropped."""
    wanted = candidates.select("items_key", F.split("items_key", r"\|").alias("items")).distinct()
    exact = verify.expsup(cells, wanted)
    return exact.where(F.col("expsup") >= F.lit(model.floor_of(minsup))).select("items_key", "k", "expsup")


def world_masks(cells: DataFrame, k: int = 2, seed: int = 1) -> DataFrame:
    """tid, item, worlds: bit w is set where `draw_worlds` has the cell in world w; cells of no world are left out."""
    numbered = cells.select("tid", "item", "p", *(F.lit(w).alias(f"w{w}") for w in range(k)))
    bits = [F.when(portable_draw(seed, f"w{w}", "tid", "item") <= F.col("p"), F.lit(1 << w)).otherwise(F.lit(0)).cast("long") for w in range(k)]
    mask = bits[0]
    for bit in bits[1:]:
        mask = mask + bit
    return numbered.select("tid", "item", mask.alias("worlds")).where("worlds > 0")


def mine_worlds(cells: DataFrame, minsup: model.MinSup, ks: tuple[int, ...], seed: int = 1) -> DataFrame:
    """worlds, items_key, k, expsup: for each number of worlds what the concatenating SampledMiner finds unverified.

    The worlds of a smaller number are among those of a larger one, so each cell is drawn once a world, and a pattern's
    worlds in a transaction are the bitwise and of its items'. Where a length has too many candidates for the
    walk, each number is mined by itself.
    """
    cells = once(cells, "cells")
    spark, least = cells.sparkSession, minsup.resolve(cells)
    floors = [model.floor_of(least * k) for k in ks]
    masks = stored(world_masks(cells, max(ks), seed), "worlds")
    counts = masks.groupBy("item").agg(*(F.sum(F.bit_count(F.col("worlds").bitwiseAND(F.lit((1 << k) - 1)))).alias(f"n{k}") for k in ks))
    reached = F.lit(False)
    for k, floor in zip(ks, floors):
        reached = reached | (F.col(f"n{k}") >= F.lit(floor))
    singles = sorted((r["item"], [r[f"n{k}"] for k in ks]) for r in counts.where(reached).limit(walk.MOST_CANDIDATES + 1).collect())
    lookup = F.broadcast(spark.createDataFrame([(i, n) for n, (i, _) in enumerate(singles)], "item string, rank int"))
    longer = None
    if len(singles) <= walk.MOST_CANDIDATES:
        paths = stored(masks.join(lookup, "item").groupBy("tid").agg(F.collect_list(F.struct("rank", "worlds")).alias("path")).select("path"), "paths")
        longer = walk.mine(paths, list(range(len(singles))), floors, list(ks))
    if longer is None:
        parts = [SampledMiner(minsup, k=k, seed=seed, verify=False).mine(cells).select(F.lit(k).alias("worlds"), "items_key", "k", "expsup") for k in ks]
        out = parts[0]
        for part in parts[1:]:
            out = out.unionByName(part)
        return out
    every = [((n,), sums) for n, (_, sums) in enumerate(singles)] + longer
    rows = [(k, model.SEPARATOR.join(singles[n][0] for n in p), len(p), float(sums[at]) / k) for p, sums in every for at, k in enumerate(ks) if sums[at] >= floors[at]]
    return spark.createDataFrame(rows, "worlds int, items_key string, k int, expsup double")


@dataclass(frozen=True)
class SampledMiner:
    """k worlds; combine: concat (mine the pooled worlds at k times the threshold) or per_world (mine each, then
    keep patterns of at least `votes` worlds: 1 is the union, k the intersection); slack lowers the threshold of
    the candidates; verify adds the exact third scan."""

    minsup: model.MinSup
    k: int = 2
    seed: int = 1
    combine: str = "concat"
    votes: int = 1
    slack: float = 0.0
    verify: bool = True
    n_groups: int | None = None
    workers: int | None = None
    conditional: str = "direct"
    builtin: bool = False

    def candidates(self, cells: DataFrame) -> tuple[DataFrame, float]:
        """Patterns of the sample with estimated supports, and the absolute threshold."""
        least = self.minsup.resolve(cells)
        low = least * (1 - self.slack)
        worlds = draw_worlds(cells, self.k, self.seed)
        options = {"n_groups": self.n_groups, "workers": self.workers, "conditional": self.conditional}
        if self.combine == "concat":
            # drawn once, read by each step of the miner
            found = miner.GroupTreeMiner(model.MinSup(absolute=low * self.k), **options).mine(stored(pooled(worlds), "worlds"))
            return found.select("items_key", "k", (F.col("expsup") / self.k).alias("expsup")), least
        if self.combine != "per_world":
            raise ValueError(f"unknown combination {self.combine}")
        parts = []
        for w in range(self.k):
            world = worlds.where(F.col("world") == w)
            if self.builtin:
                part = mine_world_builtin(world, low, 0)
            else:
                part = miner.GroupTreeMiner(model.MinSup(absolute=low), **options).mine(world.select("tid", "item", F.lit(1.0).alias("p")))
            parts.append(part.withColumn("world", F.lit(w)))
        every = parts[0]
        for part in parts[1:]:
            every = every.unionByName(part)
        voted = every.groupBy("items_key", "k").agg(F.countDistinct("world").alias("n"), F.avg("expsup").alias("expsup"))
        return voted.where(F.col("n") >= self.votes).select("items_key", "k", "expsup"), least

    def mine(self, cells: DataFrame) -> DataFrame:
        cells = once(cells, "cells")  # drawn from, counted and verified against
        found, least = self.candidates(cells)
        return exact_filter(stored(found, "candidates"), cells, least) if self.verify else found
