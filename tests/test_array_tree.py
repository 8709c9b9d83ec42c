"""Array trees against node-by-node trees, trie verification against joins, and planning by a small budget."""

import random

import numpy as np
import pytest

from probmine.operators import array_tree, growth, miner, support, tree, verify
from probmine.operators.miner import GroupTreeMiner
from probmine.sources import model


def _paths(seed):
    rng = random.Random(seed)
    items = rng.randint(1, 9)
    return items, [([(x, rng.choice([0.25, 0.5, 1.0, 0.75])) for x in sorted(rng.sample(range(items), rng.randint(1, items)))], rng.randint(1, 3)) for _ in range(rng.randint(1, 60))]


def _arrays(paths):
    cells = [c for q, _ in paths for c in q]
    return np.array([len(q) for q, _ in paths]), np.array([c[0] for c in cells]), np.array([c[1] for c in cells]), np.array([float(w) for _, w in paths])


@pytest.mark.parametrize("seed", range(25))
def test_array_trees_equal_node_trees(seed):
    items, paths = _paths(seed)
    nodes, arrays = growth.build([(q, float(w)) for q, w in paths]), array_tree.ArrayTree.of_paths(*_arrays(paths))
    assert len(arrays) == len(nodes)
    for how in ("direct", "projected"):
        for floor in (0.5, 2.0, 4.0):
            for x in range(items):
                below, local = array_tree.conditional(arrays, x, floor, how)
                want, keep = tree.conditional(nodes, x, floor, how)
                assert dict(local) == keep
                assert below is None or len(below) == len(want)
            for max_len in (0, 3):
                assert sorted(array_tree.grow(arrays, range(items), floor, how, max_len)) == sorted(growth.grow(nodes, range(items), floor, how, max_len))


def _cells(spark, n=120, seed=3):
    rng = random.Random(seed)
    rows = [(t, f"i{x}", rng.choice([0.25, 0.5, 1.0])) for t in range(n) for x in rng.sample(range(12), rng.randint(1, 9))]
    return spark.createDataFrame(rows, model.CELLS)


def test_walked_candidates_equal_joined_ones(spark):
    cells = _cells(spark)
    found = GroupTreeMiner(model.MinSup(absolute=6.0)).mine(cells).select("items_key")
    from pyspark.sql import functions as F

    wanted = found.select("items_key", F.split("items_key", r"\|").alias("items")).union(spark.createDataFrame([("i1|zz", ["i1", "zz"])], "items_key string, items array<string>"))
    rows = lambda df: sorted((r.items_key, r.k, r.expsup) for r in df.collect())
    assert rows(verify.expsup(cells, wanted)) == rows(support.itemset_expsup(cells, wanted)) == rows(verify.expsup(cells, wanted, most=3))
    assert len(rows(verify.expsup(cells, wanted))) > 30


def test_a_small_budget_splits_the_work(spark):
    cells, ms = _cells(spark), model.MinSup(absolute=6.0)
    rows = lambda m: sorted((r.items_key, r.k, r.expsup) for r in m.mine(cells).collect())
    want = rows(GroupTreeMiner(ms, engine="tree"))
    assert miner.prepare(cells, ms, group_cells=60).n_groups > miner.prepare(cells, ms).n_groups
    for budget in (10**6, 450, 10):
        assert rows(GroupTreeMiner(ms, n_groups=1, budget=budget)) == want
    from probmine.plans import planner

    e = miner.prepare(cells, ms, 1)
    assert [(c.engine, c.split_items) for c in (planner.choose(e, b) for b in (10**6, 450, 10))] == [("tree", False), ("tree", True), ("relational", False)]
