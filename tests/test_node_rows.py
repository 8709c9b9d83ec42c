"""Counts from sorted rows against trees walked node by node, and level-wise walks against the other engines."""

import random

import pytest

from probmine.operators import miner, walk
from probmine.operators.miner import GroupTreeMiner
from probmine.sources import model


def _cells(spark, seed, values=(0.25, 0.5, 1.0)):
    rng = random.Random(seed)
    rows = [(t, f"i{x}", rng.choice(values)) for t in range(150) for x in rng.sample(range(11), rng.randint(1, 9))]
    return spark.createDataFrame(rows, model.CELLS)


def _rows(df):
    return sorted(tuple(r) for r in df.select("engine", "group_id", "up", "down", "allocated", "freed", "nodes").collect())


@pytest.mark.parametrize("options", [{}, {"split_items": True}, {"max_len": 2}, {"max_len": 3}, {"max_len": 2, "split_items": True}])
def test_large_groups_are_counted_without_their_trees(spark, monkeypatch, options):
    e = miner.prepare(_cells(spark, 5), model.MinSup(absolute=9.0), 3)
    counter = GroupTreeMiner(model.MinSup(absolute=9.0), **options)
    hows = ("direct", "projected")
    want = _rows(counter.counters_of(e, hows))
    monkeypatch.setattr(miner, "COUNTED_CELLS", 10)
    monkeypatch.setattr(walk, "BLOCK_CELLS", 700)

    def no_tree(*_):
        raise AssertionError("a group's tree was built")

    monkeypatch.setattr(miner, "PrefixTree", no_tree)
    monkeypatch.setattr(miner, "_counting_kernel", no_tree)
    assert _rows(counter.counters_of(e, hows)) == want and sum(r[2] for r in want) > 1000


def test_balance_of_large_items_needs_no_tree(spark, monkeypatch, tmp_path):
    from probmine import queries_mining

    cells = _cells(spark, 8)
    monkeypatch.setattr(queries_mining, "view", lambda *_: cells)
    want = [tuple(r) for r in queries_mining.balance(spark, "").collect()]
    monkeypatch.setattr(miner, "COUNTED_CELLS", 10)
    monkeypatch.setattr(miner, "PrefixTree", None)
    monkeypatch.setattr(miner, "_counting_kernel", None)
    assert [tuple(r) for r in queries_mining.balance(spark, "").collect()] == want and want[-1][2] > 100


def test_many_different_probabilities(spark, monkeypatch):
    e = miner.prepare(_cells(spark, 6, [k / 997 for k in range(1, 998)]), model.MinSup(absolute=9.0), 2)
    counter = GroupTreeMiner(model.MinSup(absolute=9.0))
    want = _rows(counter.counters_of(e, ("direct", "projected")))
    monkeypatch.setattr(miner, "COUNTED_CELLS", 10)
    assert _rows(counter.counters_of(e, ("direct", "projected"))) == want


def test_walks_find_what_trees_find(spark, monkeypatch):
    e = miner.prepare(_cells(spark, 7), model.MinSup(absolute=6.0), 2)
    want = sorted((tuple(r.ranks), r.expsup) for r in GroupTreeMiner(model.MinSup(absolute=6.0), engine="tree").mine_encoded(e).collect())
    found = walk.mine(walk.cells_of(e.paths), list(range(e.n_items)), [model.floor_of(6.0)])
    assert sorted((p, s[0]) for p, s in found) == want and max(len(p) for p, _ in want) > 2
    monkeypatch.setattr(walk, "MOST_CANDIDATES", 5)
    assert walk.mine(walk.cells_of(e.paths), list(range(e.n_items)), [model.floor_of(6.0)]) is None
