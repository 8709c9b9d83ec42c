"""Queries that once made their data up, on given tables against DuckDB or the generator."""

from probmine import catalog
from probmine.sources import readers, workloads

DATA = "/root/testdata/sf0.001"


def _rows(df, *columns):
    return sorted(tuple(r) for r in df.select(*(columns or df.columns)).collect())


def _twin(name):
    import duckdb

    con = duckdb.connect()
    for t in ("customer", "part", "orders", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    found = con.execute(catalog.oracles()[name])
    return [c[0] for c in found.description], sorted(found.fetchall())


def test_baskets_of_the_customers(spark):
    made = catalog.queries()["generated_baskets"](spark, DATA)
    keys = workloads.table(spark, DATA, "customer").selectExpr("c_custkey as tid")
    top = keys.agg({"tid": "max"}).first()[0]
    want = readers.generate_baskets(spark, top + 1).join(keys, "tid", "left_semi")
    assert _rows(made) == _rows(want, *made.columns) and made.select("tid").distinct().count() >= 0.99 * keys.count()


def test_last_items_tree(spark):
    from probmine.operators import growth, miner
    from probmine.operators.tree import NodeCounters, conditional
    from probmine.sources import model

    columns, want = _twin("node_counts_tab3")
    assert _rows(catalog.queries()["node_counts_tab3"](spark, DATA), *columns) == want
    e = miner.prepare(workloads.view(spark, DATA, "user_evt"), model.MinSup(relative=workloads.THRESHOLDS["user_evt"]), 1)
    paths = [([(c["rank"], c["p"]) for c in r.path], 1.0) for r in e.paths.collect()]
    for engine, *numbers in want:
        count = NodeCounters()
        conditional(growth.build(paths), e.n_items - 1, model.floor_of(e.minsup), engine, count)
        assert numbers == [count.up, count.down, count.allocated, count.freed] and count.up > 100


def test_rankings_of_the_brands(spark):
    columns, want = _twin("ranking_fallacy")
    assert _rows(catalog.queries()["ranking_fallacy"](spark, DATA), *columns) == want
    assert len(want) == 25 and any(r[-1] != r[-2] for r in want)


def test_prefix_lengths_of_the_customers(spark):
    columns, want = _twin("udtf_prefixes")
    assert _rows(catalog.queries()["udtf_prefixes"](spark, DATA), *columns) == want and len(want) > 100
