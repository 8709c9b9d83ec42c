"""Work distribution over cores: static split, stealing queues, and the form that Spark's scheduler gives."""

from __future__ import annotations

import random
from collections import deque
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def detect_cores(spark: SparkSession) -> int:
    return spark.sparkContext.defaultParallelism


def static_split(items: list, n: int) -> list[list]:
    """n parts of equal size up to one, in order."""
    size, more = divmod(len(items), n)
    parts, at = [], 0
    for k in range(n):
        end = at + size + (k < more)
        parts.append(items[at:end])
        at = end
    return parts


@dataclass
class Outcome:
    makespan: float
    steals: int
    ran_by: dict = field(default_factory=dict)
    load: list[float] = field(default_factory=list)


@dataclass
class StealingQueues:
    """A deterministic model of stealing: each worker serves its own queue from the head; an idle one takes from
    the tail of a random other queue that isn't empty. Tasks are (name, cost)."""

    n: int
    seed: int = 0
    steal: bool = True

    def run(self, tasks: list[tuple[object, float]]) -> Outcome:
        queues = [deque(part) for part in static_split(tasks, self.n)]
        rng = random.Random(self.seed)
        clock = [0.0] * self.n
        load = [0.0] * self.n
        out = Outcome(0.0, 0)
        active = set(range(self.n))
        while active:
            worker = min(active, key=lambda w: (clock[w], w))
            if queues[worker]:
                name, cost = queues[worker].popleft()
            else:
                victims = [v for v in range(self.n) if queues[v]] if self.steal else []
                if not victims:
                    active.discard(worker)
                    continue
                name, cost = queues[rng.choice(victims)].pop()
                out.steals += 1
            clock[worker] += cost
            load[worker] += cost
            out.ran_by[name] = worker
        out.makespan, out.load = max(clock, default=0.0), load
        return out


def item_tasks(paths: DataFrame) -> DataFrame:
    """task_id (a rank), path, n: one mining task for each item, smaller than groups and pulled by idle cores."""
    bare = F.transform("path", lambda c: F.struct(c["rank"].alias("rank"), c["p"].alias("p")))
    at = paths.select(bare.alias("path")).select("path", F.posexplode("path").alias("pos", "x"))
    cut = at.select(F.col("x.rank").alias("task_id"), F.slice("path", F.lit(1), F.col("pos") + 1).alias("path"))
    return cut.groupBy("task_id", "path").agg(F.count(F.lit(1)).alias("n"))


def worth_parallel(estimated_cells: int, least_cells: int = 20_000) -> bool:
    """Below this much work one worker is faster than the start of several."""
    return estimated_cells >= least_cells
