"""Streams against their batch twins."""

import pytest
from pyspark.sql import functions as F

from probmine.sources import model
from probmine.streaming import windows as S

EVENTS = "event_id long, user_id long, ts timestamp, event_type string"


@pytest.fixture()
def source(spark, tmp_path):
    from datetime import datetime, timedelta

    start = datetime(2024, 1, 1)
    rows = [(i, i % 5, start + timedelta(minutes=11 * i), ("view", "click", "purchase")[i * i % 3]) for i in range(300)]
    path = f"{tmp_path}/events"
    for k in range(3):
        spark.createDataFrame(rows[k * 100 : (k + 1) * 100], EVENTS).coalesce(1).write.mode("append").parquet(path)
    return path


def drained(stream, name, mode="append"):
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination(120)
    return query


def as_set(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("slide", [None, "6 hours"])
def test_windows(spark, source, slide):
    batch = as_set(S.window_expsup(S.readings(spark.read.schema(EVENTS).parquet(source)), slide=slide))
    name = f"w_{slide is None}"
    drained(S.window_expsup(S.readings(S.read_events(spark, source, EVENTS, 3)), slide=slide), name, "complete")
    assert as_set(spark.table(name)) == batch


def test_dedupe_and_sink(spark, source, tmp_path):
    spark.read.schema(EVENTS).parquet(source).limit(50).coalesce(1).write.mode("append").parquet(source)
    stream = S.dedupe(S.readings(S.read_events(spark, source, EVENTS, 10)), "100 days")
    S.write(stream, f"{tmp_path}/out", f"{tmp_path}/cp").awaitTermination(120)
    assert spark.read.parquet(f"{tmp_path}/out").count() == 300


def test_sessions_and_pairs(spark, source):
    table = S.readings(spark.read.schema(EVENTS).parquet(source))
    assert S.session_baskets(table, "2 hours").count() == 5
    stream = S.readings(S.read_events(spark, source, EVENTS, 3))
    views, buys = (stream.where(F.col("item") == x) for x in ("view", "click"))
    drained(S.pair_events(views, buys), "pairs")
    assert as_set(spark.table("pairs")) == as_set(S.pair_events(table.where("item = 'view'"), table.where("item = 'click'")))
    dim = spark.createDataFrame([(k, f"seg{k}") for k in range(5)], "user_id long, segment string")
    drained(S.enrich(stream, dim, "user_id"), "enriched")
    assert spark.table("enriched").where("segment is null").count() == 0


def test_decay(spark, source):
    want = {r["item"]: r.score for r in S.decayed_batch(S.readings(spark.read.schema(EVENTS).parquet(source)), 7200.0).collect()}
    drained(S.decayed(S.readings(S.read_events(spark, source, EVENTS, 3)), 7200.0), "decay", "update")
    got = {r["item"]: r.score for r in spark.table("decay").groupBy("item").agg(F.max_by("score", "ts").alias("score")).collect()}
    assert got == pytest.approx(want)


def test_mine_closed_windows(spark, source, tmp_path):
    S.mine_windows(S.readings(S.read_events(spark, source, EVENTS, 1)), model.MinSup(absolute=1.0), f"{tmp_path}/mined", f"{tmp_path}/cp2").awaitTermination(240)
    assert spark.read.parquet(f"{tmp_path}/mined").count() > 0


def test_late_rows_drop(spark, source):
    from datetime import datetime

    whole = S.window_expsup(S.readings(spark.read.schema(EVENTS).parquet(source)), "1 hour")
    in_time = {(r.start, r["item"]): r.expsup for r in whole.collect()}
    spark.createDataFrame([(1000, 1, datetime(2024, 1, 1, 0, 5), "view")], EVENTS).coalesce(1).write.mode("append").parquet(source)
    query = drained(S.window_expsup(S.readings(S.read_events(spark, source, EVENTS, 1)), "1 hour", watermark="1 minute"), "late")
    got = {(r.start, r["item"]): r.expsup for r in spark.table("late").collect()}
    assert S.dropped_rows(query) == 1
    assert got.items() <= in_time.items() and min(in_time) in got and len(got) > len(in_time) // 2
