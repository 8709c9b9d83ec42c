"""Several numbers of worlds mined in one pass, against one run for each."""

from probmine import queries_mining
from probmine.operators import sampling, walk
from probmine.operators.miner import GroupTreeMiner
from probmine.sources import model

from .test_node_rows import _cells

MS = model.MinSup(relative=0.08)


def _found(df):
    return {(r.items_key, r.k, round(r.expsup, 9)) for r in df.collect()}


def test_numbers_of_worlds_in_one_pass(spark, monkeypatch):
    cells = _cells(spark, 9)
    want = {k: _found(sampling.SampledMiner(MS, k=k, verify=False).mine(cells)) for k in (1, 3, 8)}
    assert min(len(w) for w in want.values()) > 20 and max(k for w in want.values() for _, k, _ in w) > 1
    for most in (walk.MOST_CANDIDATES, 5):  # the walk, and each number by itself
        monkeypatch.setattr(walk, "MOST_CANDIDATES", most)
        rows = sampling.mine_worlds(cells, MS, (1, 3, 8)).collect()
        assert {k: {(r.items_key, r.k, round(r.expsup, 9)) for r in rows if r.worlds == k} for k in want} == want
        assert _found(GroupTreeMiner(MS, engine="walk").mine(cells)) == _found(GroupTreeMiner(MS).mine(cells))


def test_quality_draws_each_world_once(spark, monkeypatch):
    cells, drawn = _cells(spark, 10), []
    plain = sampling.portable_draw
    monkeypatch.setattr(queries_mining, "view", lambda *_: cells)
    monkeypatch.setattr(sampling, "portable_draw", lambda *a: drawn.append(a) or plain(*a))
    rows = queries_mining.sampling_quality(spark, "").collect()
    assert [(r.worlds, r.verified) for r in rows] == [(k, v) for k in (1, 2, 4, 8) for v in (False, True)]
    assert all(r.fp == 0 for r in rows if r.verified) and len(drawn) == 8
