"""The evaluation's experiments on the given tables: each prints one JSON line per run."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .operators import growth, levelwise, measures, miner, sampling, scheduling
from .operators.miner import GroupTreeMiner
from .operators.tree import NodeCounters, conditional
from .plans.shared import stored
from .sources import model, readers, workloads

#: Generated transactions of the growing runs.
GENERATED = (50_000, 200_000, 500_000)


def _say(experiment: str, **values) -> None:
    print(json.dumps({"experiment": experiment, **values}), flush=True)


def _cells(spark, d, name):
    return stored(workloads.view(spark, d, name), "cells")


def _run(make) -> tuple[float, int]:
    took, n = measures.timed(make)
    return round(took, 2), n


def serial_against_distributed(spark: SparkSession, d: str) -> None:
    """The serial miner against the distributed one, as data and thresholds change.

    Generated baskets have ten items of a thousand on average and a probability of its own in every cell.
    """
    views = [(name, share, lambda n=name: _cells(spark, d, n)) for name, share in (("cust_brand", 0.15), ("cust_brand", 0.05), ("doc_word", 0.2))]
    views += [(f"generated_{n}", 0.002, lambda n=n: stored(readers.generate_baskets(spark, n), "cells")) for n in GENERATED]
    for name, share, make in views:
        cells, ms = make(), model.MinSup(relative=share)
        one, n1 = _run(lambda: miner.mine_serial(cells, ms))
        many, n2 = _run(lambda: GroupTreeMiner(ms, engine="tree", split_items=True).mine(cells))
        cores = scheduling.detect_cores(spark)
        _say("serial_against_distributed", view=name, minsup=share, serial_s=one, distributed_s=many, cores=cores, speedup=round(measures.speedup(one, many), 2), efficiency=round(measures.efficiency(one, many, cores), 2), patterns=[n1, n2])


def large_baskets(spark: SparkSession, d: str) -> None:
    """Two million generated baskets, as the evaluation's synthetic sets; distributed only."""
    cells = stored(readers.generate_baskets(spark, 2_000_000), "cells")
    for engine in ("auto", "relational"):
        took, n = _run(lambda: GroupTreeMiner(model.MinSup(relative=0.002), engine=engine).mine(cells))
        _say("large_baskets", engine=engine, transactions=2_000_000, minsup=0.002, seconds=took, patterns=n)


def workers(spark: SparkSession, d: str) -> None:
    """1, 2, 4 and 8 mining tasks at a time, short and long runs, with the balance of item tasks."""
    for name, share in (("cust_brand", 0.25), ("cust_brand", 0.05), ("vec_dim", 0.01)):
        cells, ms = _cells(spark, d, name), model.MinSup(relative=share)
        e = miner.prepare(cells, ms)
        counts = (1, 2, 4, 8)
        times = [_run(lambda: GroupTreeMiner(ms, engine="tree", split_items=True, workers=w).mine_encoded(e))[0] for w in counts]
        costs = [(r.rank, float(r.cells)) for r in e.paths.select(F.posexplode("path").alias("pos", "c")).groupBy("c.rank").agg(F.sum(F.col("pos") + 1).alias("cells")).orderBy("rank").collect()]
        balance = {w: [round(measures.balance(scheduling.StealingQueues(w, seed=1, steal=s).run(costs).load), 2) for s in (False, True)] for w in counts}
        _say("workers", view=name, minsup=share, workers=counts, seconds=times, speedup=[round(times[0] / t, 2) for t in times], balance_static_stealing=balance)


def conditional_builds(spark: SparkSession, d: str) -> None:
    """Direct against projected conditional trees over falling thresholds."""
    for name, shares in (("doc_word", (0.4, 0.3, 0.25)), ("cust_brand", (0.25, 0.15, 0.10))):
        cells = _cells(spark, d, name)
        for share in shares:
            ms = model.MinSup(relative=share)
            e = miner.prepare(cells, ms)
            out = {}
            for how in ("direct", "projected"):
                m = GroupTreeMiner(ms, conditional=how)
                took, n = _run(lambda: m.mine_encoded(e))
                row = m.counters(e).agg(*(F.sum(c).alias(c) for c in ("up", "down", "allocated", "freed"))).first()
                out[how] = {"seconds": took, "patterns": n, **{k: int(v or 0) for k, v in row.asDict().items()}}
            _say("conditional_builds", view=name, minsup=share, **out)


def sampled(spark: SparkSession, d: str) -> None:
    """Sampling with k worlds against exact mining, one and two workers, with accuracy."""
    for name, share in (("cust_brand", 0.15), ("market_50", 0.01), ("doc_word", 0.3)):
        cells, ms = _cells(spark, d, name), model.MinSup(relative=share)
        exact_s, _ = _run(lambda: GroupTreeMiner(ms).mine(cells))
        exact = stored(GroupTreeMiner(ms).mine(cells), "exact")
        n = model.count_transactions(cells)
        for k in (1, 2, 4, 8):
            for w in (1, 2):
                took, _ = _run(lambda: sampling.SampledMiner(ms, k=k, workers=w, verify=False).mine(cells))
                verified, _ = _run(lambda: sampling.SampledMiner(ms, k=k, workers=w).mine(cells))
                _say("sampled", view=name, minsup=share, worlds=k, workers=w, exact_s=exact_s, sampled_s=took, verified_s=verified)
            found = stored(sampling.SampledMiner(ms, k=k, verify=False).mine(cells), "found")
            checked = sampling.exact_filter(found, cells, ms.of(n))
            for how, result in (("raw", found), ("verified", checked)):
                q, err = measures.set_quality(result, exact).first(), measures.support_error(result, exact, n).first()
                _say("sampled_accuracy", view=name, minsup=share, worlds=k, result=how, precision=round(q.precision, 4), recall=round(q.recall, 4), f1=round(q.f1, 4), mean_error_by_n=round(err.mean_by_n or 0, 6))


def node_accounting(spark: SparkSession, d: str) -> None:
    """The worked example's visited, allocated and freed nodes."""
    paths = [([(workloads.TAB3_ORDER.index(i), 1.0) for i in items], 1.0) for items in workloads.TAB3.values()]
    for how in ("direct", "projected"):
        count = NodeCounters()
        conditional(growth.build(paths), len(workloads.TAB3_ORDER) - 1, model.floor_of(3.0), how, count)
        _say("node_accounting", how=how, up=count.up, down=count.down, allocated=count.allocated, freed=count.freed)


def exactness(spark: SparkSession, d: str) -> None:
    """Every exact engine finds the same patterns."""
    cells, ms = _cells(spark, d, "cust_brand"), model.MinSup(relative=0.15)
    base = stored(GroupTreeMiner(ms).mine(cells), "base")
    for name, make in {
        "serial": lambda: miner.mine_serial(cells, ms),
        "projected": lambda: GroupTreeMiner(ms, conditional="projected").mine(cells),
        "split_items": lambda: GroupTreeMiner(ms, split_items=True).mine(cells),
        "relational": lambda: GroupTreeMiner(ms, engine="relational").mine(cells),
        "levelwise": lambda: levelwise.mine(cells, ms),
    }.items():
        _say("exactness", engine=name, same=measures.same_patterns(base, make()))  # supports too


def tree_sizes(spark: SparkSession, d: str) -> None:
    """Nodes of uncertain and precise trees in one group."""
    for name, share in workloads.THRESHOLDS.items():
        e = miner.prepare(_cells(spark, d, name), model.MinSup(relative=share), 1)
        row = measures.tree_stats(e).first()
        if row:
            _say("tree_sizes", view=name, cells=row.cells, uncertain_nodes=row.uncertain_nodes, precise_nodes=row.precise_nodes)


def groups(spark: SparkSession, d: str) -> None:
    """Number of groups against replication and time."""
    cells, ms = _cells(spark, d, "cust_brand"), model.MinSup(relative=0.15)
    for g in (1, 2, 4, 8, 16, 64):
        took, _ = _run(lambda: GroupTreeMiner(ms, n_groups=g).mine(cells))
        row = measures.emission_stats(miner.prepare(cells, ms, g)).first()
        _say("groups", groups=g, seconds=took, replication=round(row.replication, 3), prefixes=row.prefixes, distinct_prefixes=row.distinct_prefixes)


EXPERIMENTS = {f.__name__: f for f in (serial_against_distributed, large_baskets, workers, conditional_builds, sampled, exactness, node_accounting, tree_sizes, groups)}


def main(spark: SparkSession, d: str, names: list[str]) -> None:
    for name in names or EXPERIMENTS:
        EXPERIMENTS[name](spark, d)
