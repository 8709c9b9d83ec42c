"""The two worked examples, the trees' node counts, and the possible-world oracle."""

import random

import pytest

from probmine.operators import baselines, emission, growth, measures, miner, scheduling, support, tree
from probmine.operators.miner import GroupTreeMiner
from probmine.sources import model, workloads

ORDER = workloads.TAB3_ORDER


def as_dict(df):
    return {r.items_key: r.expsup for r in df.collect()}


def table3_tree():
    t = tree.PrefixTree()
    for items in workloads.TAB3.values():
        t.insert([(ORDER.index(c), 1.0) for c in items])
    return t


def test_singletons(spark):
    got = {r.item: r.expsup for r in support.singleton_expsup(workloads.tab1(spark)).collect()}
    assert got == {"a": 1.0, "b": 1.0, "c": 1.0, "d": 1.0, "p": 0.5, "u": 0.5}


def test_pruning_groups_and_prefixes(spark):
    e = miner.prepare(workloads.tab1(spark), model.MinSup(absolute=1.0), 2)
    groups = {r["item"]: r.group_id for r in e.items.collect()}
    assert groups == {"a": 1, "b": 1, "c": 2, "d": 2}
    lists = {r.tid: r.g for r in e.paths.select("tid", emission.group_ids().alias("g")).collect()}
    assert lists == {1: [1, 1, 2, 2], 2: [1, 1]}
    names = {r["rank"]: r["item"] for r in e.items.collect()}
    prefixes = sorted((r.group_id, "".join(names[c["rank"]] for c in r.path)) for r in emission.group_prefixes(e.paths).collect())
    assert prefixes == [(1, "ab"), (1, "ab"), (2, "abcd")]
    merged = sorted((r.group_id, r.n) for r in emission.compress(emission.group_prefixes(e.paths)).collect())
    assert merged == [(1, 2), (2, 1)]


def test_mining_the_first_example(spark):
    e = miner.prepare(workloads.tab1(spark), model.MinSup(absolute=1.0), 2)
    longer = miner.decode(GroupTreeMiner(model.MinSup(absolute=1.0), 2).mine_encoded(e), e.items, e.n_items)
    assert as_dict(longer) == {"c|d": 1.0}
    assert as_dict(GroupTreeMiner(model.MinSup(absolute=1.0), 2).mine(workloads.tab1(spark))) == {"a": 1.0, "b": 1.0, "c": 1.0, "d": 1.0, "c|d": 1.0}


def test_counting_reverses_the_ranking(spark):
    cells = spark.createDataFrame([(1, "a", 0.9), *((t, "b", 0.1) for t in range(1, 8))], model.CELLS)
    got = {r["item"]: (r.rank_expsup, r.rank_count) for r in support.compare_rankings(cells).collect()}
    assert got == {"a": (1, 2), "b": (2, 1)}


@pytest.mark.parametrize("how, want", [("direct", (9, 4, 2, 0)), ("projected", (9, 8, 9, 7))])
def test_node_counts(how, want):
    t = table3_tree()
    count = tree.NodeCounters()
    below, local = tree.conditional(t, ORDER.index("d"), model.floor_of(3), how, count)
    assert len(t) == 20 and local == {0: 3.0, 2: 3.0}
    assert (count.up, count.down, count.allocated, count.freed) == want
    assert list(below.paths()) == [([(0, 1.0), (2, 1.0)], 3.0)]


def test_local_counts():
    local, _ = tree.sweep_up(table3_tree(), ORDER.index("d"), tree.NodeCounters())
    assert {ORDER[r]: s for r, s in local.items()} == {"a": 3, "b": 2, "c": 3, "q": 1, "t": 1, "u": 1, "w": 1}


def test_second_example_has_26_patterns(spark):
    got = GroupTreeMiner(model.MinSup(absolute=3.0)).mine(workloads.tab3(spark), order=list(ORDER)).collect()
    assert sorted(r.k for r in got) == [1] * 8 + [2] * 11 + [3] * 6 + [4]
    assert {r.items_key for r in got if "d" in r.items_key} == {"d", "a|d", "c|d", "a|c|d"}
    library = baselines.precise_growth(workloads.tab3(spark), model.MinSup(absolute=3.0))
    assert {r.items_key for r in library.collect()} == {r.items_key for r in got}


def test_merged_trees_equal_one_tree():
    rng = random.Random(4)
    paths = [sorted({rng.randrange(6) for _ in range(4)}) for _ in range(30)]
    make = lambda rows: growth.build([([(r, 0.5) for r in p], 1.0) for p in rows])
    whole, merged = make(paths), tree.merge(make(paths[:15]), make(paths[15:]))
    assert len(whole) == len(merged) and whole.supports() == pytest.approx(merged.supports())


@pytest.mark.parametrize("seed", range(6))
def test_product_formula_equals_possible_worlds(spark, seed):
    rng = random.Random(seed)
    cells = [(t, i, rng.choice([0.25, 0.5, 0.75, 1.0])) for t in range(4) for i in "abcd" if rng.random() < 0.75]
    worlds = baselines.enumerate_worlds(cells)
    ranks = {i: r for r, i in enumerate("abcd")}
    paths = [([(ranks[i], p) for t, i, p in cells if t == n], 1.0) for n in range(4)]
    least = 0.4
    for how in ("direct", "projected"):
        found = {tuple("abcd"[r] for r in ranks_): s for ranks_, s in growth.mine_serial(paths, model.floor_of(least), how)}
        want = {k: v for k, v in worlds.items() if len(k) > 1 and v >= least - 1e-9}
        assert found.keys() == want.keys()
        assert all(found[k] == pytest.approx(want[k]) for k in want)


@pytest.mark.parametrize("seed", range(5))
def test_direct_build_allocates_no_more(seed):
    rng = random.Random(seed)
    paths = [([(r, rng.choice([0.5, 1.0])) for r in sorted(rng.sample(range(12), rng.randint(2, 9)))], 1.0) for _ in range(60)]
    t = growth.build(paths)
    for x in t.header:
        a, b = tree.NodeCounters(), tree.NodeCounters()
        first, _ = tree.conditional(t, x, 5.0, "direct", a)
        second, _ = tree.conditional(t, x, 5.0, "projected", b)
        assert a.allocated <= b.allocated and a.freed == 0
        assert sorted(map(str, first.paths())) == sorted(map(str, second.paths()))


@pytest.mark.parametrize("seed", range(8))
def test_stealing(seed):
    rng = random.Random(seed)
    tasks = [(i, rng.expovariate(1)) for i in range(rng.randint(1, 40))]
    for n in (1, 2, 4):
        static = scheduling.StealingQueues(n, seed, steal=False).run(tasks)
        stolen = scheduling.StealingQueues(n, seed).run(tasks)
        assert set(stolen.ran_by) == {i for i, _ in tasks}
        assert stolen.makespan <= static.makespan + max(c for _, c in tasks) + 1e-9
        assert sum(stolen.load) == pytest.approx(sum(c for _, c in tasks))
    assert measures.balance([1.0, 1.0]) == 1.0 and measures.efficiency(8.5, 1.0, 11) == pytest.approx(8.5 / 11)
