"""All engines and physical options give the same patterns; invariants, bad input, plans."""

import pytest

from probmine.operators import grouping, levelwise, measures, miner, patterns, relational, sampling
from probmine.operators.miner import GroupTreeMiner
from probmine.plans import planner
from probmine.sources import model, readers

MS = model.MinSup(relative=0.2)


@pytest.fixture(scope="module")
def cells(spark):
    rows = [(t, f"i{(t * 7 + j * j) % 11}", (1 + (t * 3 + j) % 16) / 16) for t in range(120) for j in range(7)]
    return model.dedupe(spark.createDataFrame(rows, model.CELLS)).persist()


@pytest.fixture(scope="module")
def want(cells):
    return found(levelwise.mine(cells, MS))


def found(df):
    return {(r.items_key, r.k, round(r.expsup, 9)) for r in df.collect()}


@pytest.mark.parametrize(
    "options",
    [
        {},
        {"n_groups": 1},
        {"n_groups": 5, "grouping": "round_robin"},
        {"n_groups": 3, "grouping": "balanced", "conditional": "projected"},
        {"split_items": True, "workers": 3},
        {"engine": "relational"},
        {"engine": "auto"},
    ],
)
def test_engines_agree(cells, want, options):
    assert found(GroupTreeMiner(MS, **options).mine(cells)) == want


def test_serial_and_waves_agree(cells, want):
    assert found(miner.mine_serial(cells, MS)) == want
    e = miner.prepare(cells, MS, 2)
    waves = relational.grow(e.paths, e.minsup, wave_items=3)
    assert found(miner.singletons(e.items).unionByName(miner.decode(waves, e.items, e.n_items))) == want


def test_anti_monotone_and_unique(cells, want):
    sup = {k: s for k, _, s in want}
    assert len(sup) == len(want)
    for key, s in sup.items():
        items = key.split("|")
        for x in items:
            rest = "|".join(i for i in items if i != x)
            assert not rest or sup[rest] >= s - 1e-9


def test_certain_items_count(spark, cells):
    from pyspark.sql import functions as F

    certain = cells.withColumn("p", F.lit(1.0))
    ms = model.MinSup(relative=0.5)
    assert found(GroupTreeMiner(ms).mine(certain)) == {(r.items_key, r.k, float(r.expsup)) for r in sampling.mine_world_builtin(certain.select("tid", "item"), ms.resolve(certain), 0).collect()}


def test_max_len(cells, want):
    for engine in ("tree", "relational"):
        assert found(GroupTreeMiner(MS, max_len=2, engine=engine).mine(cells)) == {w for w in want if w[1] <= 2}


def test_worlds(cells):
    a = sampling.draw_worlds(cells, 3, seed=9)
    b = sampling.draw_worlds(cells.repartition(7), 3, seed=9)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    sure = cells.where("p = 1").select("tid", "item")
    for w in range(3):
        assert sure.exceptAll(a.where(f"world = {w}").select("tid", "item")).isEmpty()
    kept, expected = a.count(), 3 * cells.agg({"p": "sum"}).first()[0]
    assert abs(kept - expected) < 0.08 * expected


def test_verified_samples_have_no_false_positives(cells, want):
    for options in ({"combine": "concat"}, {"combine": "per_world", "votes": 2}, {"slack": 0.1}):
        assert found(sampling.SampledMiner(MS, **options).mine(cells)) <= want


def test_quality_and_error(cells):
    exact = GroupTreeMiner(MS).mine(cells)
    row = measures.set_quality(exact, exact).first()
    assert (row.precision, row.recall, row.f1, row.jaccard) == (1.0, 1.0, 1.0, 1.0)
    assert measures.support_error(exact, exact, 120).first().max_relative == 0.0
    assert measures.same_patterns(exact, exact)


def test_bad_input(spark):
    rows = [(1, "a", None), (1, "b", 0.0), (1, "c", -0.1), (1, None, 0.5), (2, "d", 0.5), (None, "e", 0.5)]
    df = spark.createDataFrame(rows, model.CELLS)
    assert [tuple(r) for r in model.cleaned(df).collect()] == [(2, "d", 0.5)]
    report = model.validate(df).first()
    assert (report.null_item, report.null_p, report.nonpositive_p, report.above_one_p) == (1, 1, 2, 0)
    too_high = spark.createDataFrame([(1, "a", 1.2), (1, "b", float("nan"))], model.CELLS)
    with pytest.raises(Exception, match="out of range"):
        model.cleaned(too_high).collect()
    assert model.cleaned(too_high, "drop").isEmpty()
    with pytest.raises(Exception, match="repeats"):
        model.dedupe(spark.createDataFrame([(1, "a", 0.5), (1, "a", 0.5)], model.CELLS), "error").collect()
    with pytest.raises(ValueError):
        model.MinSup()


def test_empty_and_hopeless(spark, cells):
    nothing = spark.createDataFrame([], model.CELLS)
    for engine in ("tree", "relational"):
        assert GroupTreeMiner(model.MinSup(absolute=1.0), engine=engine).mine(nothing).collect() == []
        assert GroupTreeMiner(model.MinSup(absolute=1e6), engine=engine).mine(cells).collect() == []
    single = spark.createDataFrame([(1, "a", 1.0)], model.CELLS)
    assert found(GroupTreeMiner(model.MinSup(absolute=1.0)).mine(single)) == {("a", 1, 1.0)}


def test_closed_maximal_rules(spark):
    rows = [("a", 1, 4.0), ("b", 1, 3.0), ("c", 1, 2.0), ("a|b", 2, 3.0), ("a|c", 2, 1.0)]
    p = spark.createDataFrame(rows, model.PATTERNS)
    assert {r.items_key for r in patterns.closed(p).collect()} == {"a", "c", "a|b", "a|c"}
    assert {r.items_key for r in patterns.maximal(p).collect()} == {"a|b", "a|c"}
    assert {(r.antecedent, r.consequent): (r.confidence, r.lift) for r in patterns.rules(p, 0.7).collect()} == {("a", "b"): (0.75, 0.25), ("b", "a"): (1.0, 0.25)}


def test_planner_moves_on_with_size(cells):
    e = miner.prepare(cells, MS, 2)
    assert planner.choose(e).engine == "tree"
    assert planner.choose(e, 10).engine == "relational"


def test_plans(spark, cells):
    e = miner.prepare(cells, MS, 2)
    from probmine.operators import emission, support

    encoded = emission.encode(cells, grouping.reverse_map(e.items, e.n_items))
    assert planner.uses(encoded, "BroadcastHashJoin")["BroadcastHashJoin"] == 1
    prefixes = emission.compress(emission.group_prefixes(e.paths))
    counts = planner.uses(prefixes, "Python", "Arrow", "Cartesian")
    assert not any(counts.values())
    assert planner.uses(support.singleton_expsup(cells), "partial_sum")["partial_sum"] == 1


def test_text_baskets_and_sinks(spark, cells, tmp_path):
    readers.write_basket_text(cells, f"{tmp_path}/baskets")
    back = readers.read_basket_text(spark, f"{tmp_path}/baskets")
    total = lambda df: round(df.agg({"p": "sum"}).first()[0], 6)
    assert back.count() == cells.count() and total(back) == total(cells)
    mined = GroupTreeMiner(MS).mine(cells)
    for form in ("parquet", "json", "csv"):
        readers.write_patterns(mined, f"{tmp_path}/{form}", form)
    assert readers.load(spark, f"{tmp_path}/parquet").count() == mined.count() == readers.load(spark, f"{tmp_path}/json", "json").count()
    made = readers.generate_baskets(spark, 500, 10, 100)
    n = made.groupBy("tid").count().agg({"count": "avg"}).first()[0]
    assert 7 < n < 11


@pytest.mark.parametrize("how", ["contiguous", "balanced"])
def test_ranks_and_groups_by_ranges(spark, monkeypatch, how):
    rows = [(f"i{k:03d}", float(k * 37 % 50)) for k in range(230)]
    frequent = spark.createDataFrame(rows, "item string, expsup double").repartition(3)
    as_rows = lambda df: sorted(tuple(r) for r in df.select("item", "rank", "group_id").collect())
    one_task = as_rows(grouping.assign_groups(grouping.rank_items(frequent), 7, how))
    monkeypatch.setattr(grouping, "BROADCAST_ITEMS", 40)
    monkeypatch.setattr(grouping, "STRETCH", 16)
    ranked = grouping.rank_items(frequent, n_items=230)
    assert as_rows(grouping.assign_groups(ranked, 7, how, 230)) == one_task
    best = sorted(rows, key=lambda r: (-r[1], r[0]))
    assert [r[0] for r in sorted(one_task, key=lambda r: r[1])] == [r[0] for r in best]


def test_groups_of_short_and_long_runs(spark):
    assert grouping.auto_groups(spark, 100, 1_000) == 1
    assert grouping.auto_groups(spark, 100, 50_000) == spark.sparkContext.defaultParallelism
    assert grouping.auto_groups(spark, 100, 50_000, 1_000) == 50
