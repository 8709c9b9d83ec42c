"""Streams of readings (event_id, user_id, ts, item, p): windowed supports, sessions, deduplication, joins, mining of closed windows."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.probability import sixteenths
from ..operators.miner import GroupTreeMiner
from ..sources import model


def read_events(spark: SparkSession, path: str, schema, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def readings(events: DataFrame) -> DataFrame:
    """Cells with a time, from the events table or a stream of it."""
    p = sixteenths(F.col("event_id") * 7 + F.col("user_id") * 3)
    return events.select("event_id", "user_id", "ts", F.col("event_type").alias("item"), p.alias("p"))


def _window(length: str, slide: str | None):
    return F.window("ts", length, slide) if slide else F.window("ts", length)


def window_expsup(cells: DataFrame, length: str = "1 day", slide: str | None = None, watermark: str = "2 hours") -> DataFrame:
    """start, item, expsup of tumbling or sliding windows; the same code for streams and tables."""
    late = cells.withWatermark("ts", watermark) if cells.isStreaming else cells
    sums = late.groupBy(_window(length, slide).alias("w"), "item").agg(F.sum("p").alias("expsup"))
    return sums.select(F.col("w.start").alias("start"), "item", "expsup")


def session_baskets(cells: DataFrame, gap: str = "30 minutes", watermark: str = "2 hours") -> DataFrame:
    """user_id, start, items: transactions that end after a gap of inactivity."""
    late = cells.withWatermark("ts", watermark) if cells.isStreaming else cells
    baskets = late.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_set(F.struct("item", "p"))).alias("items"))
    return baskets.select("user_id", F.col("w.start").alias("start"), "items")


def dedupe(cells: DataFrame, watermark: str = "2 hours") -> DataFrame:
    """One row for each event_id."""
    if cells.isStreaming:
        return cells.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
    return cells.dropDuplicates(["event_id"])


def enrich(cells: DataFrame, dimension: DataFrame, key: str) -> DataFrame:
    """Stream with a table."""
    return cells.join(dimension, key, "left")


def pair_events(left: DataFrame, right: DataFrame, within: str = "1 hour", watermark: str = "2 hours") -> DataFrame:
    """Two streams (or tables): a right event of the same user at most `within` after a left one."""
    a = left.select(F.col("user_id"), F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts"))
    b = right.select(F.col("user_id").alias("other"), F.col("event_id").alias("second_id"), F.col("ts").alias("second_ts"))
    if left.isStreaming:
        a, b = a.withWatermark("first_ts", watermark), b.withWatermark("second_ts", watermark)
    return a.join(b, F.expr(f"user_id = other and second_ts > first_ts and second_ts <= first_ts + interval {within}")).drop("other")


def decayed(cells: DataFrame, half_life_seconds: float, watermark: str = "2 hours") -> DataFrame:
    """item, ts, score: exponentially decayed expected support as of each item's latest event, kept as state that times out after ten half-lives."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, frames, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        score, last = state.get if state.exists else (0.0, 0.0)
        for frame in frames:
            for ts, p in sorted(zip(frame["ts"].astype("int64") / 1e9 if frame["ts"].dtype.kind == "i" else frame["ts"].map(pd.Timestamp.timestamp), frame["p"])):
                score = score * 0.5 ** (max(0.0, ts - last) / half_life_seconds) + p if last else p
                last = max(last, ts)
        state.update((score, last))
        deadline = int((last + 10 * half_life_seconds) * 1000)
        if deadline > state.getCurrentWatermarkMs():
            state.setTimeoutTimestamp(deadline)
        yield pd.DataFrame({"item": [key[0]], "ts": [last], "score": [score]})

    late = cells.withWatermark("ts", watermark)
    return late.groupBy("item").applyInPandasWithState(step, "item string, ts double, score double", "score double, last double", "update", GroupStateTimeout.EventTimeTimeout)


def decayed_batch(cells: DataFrame, half_life_seconds: float) -> DataFrame:
    """Batch twin of decayed."""
    last = cells.groupBy("item").agg(F.max(F.col("ts").cast("timestamp").cast("double")).alias("last"))
    weighted = cells.join(last, "item").select("item", "last", (F.col("p") * F.pow(F.lit(0.5), (F.col("last") - F.col("ts").cast("timestamp").cast("double")) / half_life_seconds)).alias("w"))
    return weighted.groupBy("item").agg(F.first("last").alias("ts"), F.sum("w").alias("score"))


def mine_windows(cells: DataFrame, minsup: model.MinSup, sink: str, checkpoint: str, length: str = "1 day", watermark: str = "2 hours"):
    """Starts a query that mines each closed window of baskets and writes its patterns to sink/window=<start>.

    A batch that runs again overwrites its windows, so results don't double.
    """
    late = cells.withWatermark("ts", watermark)
    baskets = late.groupBy(F.window("ts", length).alias("w"), "user_id").agg(F.collect_set(F.struct("item", "p")).alias("items"))

    def mine(batch: DataFrame, batch_id: int) -> None:
        closed = batch.select(F.col("w.start").alias("start"), F.col("user_id").alias("tid"), F.inline("items"))
        closed = closed.groupBy("start", "tid", "item").agg(F.max("p").alias("p")).persist()
        for row in closed.select("start").distinct().collect():  # windows that closed in one trigger
            part = closed.where(F.col("start") == F.lit(row.start)).select(F.col("tid").cast("bigint").alias("tid"), "item", "p")
            GroupTreeMiner(minsup).mine(part).write.mode("overwrite").parquet(f"{sink}/window={row.start:%Y%m%dT%H%M%S}")
        closed.unpersist()

    return baskets.writeStream.outputMode("append").foreachBatch(mine).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def dropped_rows(query) -> int:
    """Late rows that a query's stateful operators dropped, as far as its recent progress tells; rows that a partial
    aggregation merged count as one."""
    return sum(state.numRowsDroppedByWatermark for progress in query.recentProgress for state in progress.stateOperators)


def write(stream: DataFrame, path: str, checkpoint: str, mode: str = "append"):
    """A Parquet sink that stops when the source is used up."""
    return stream.writeStream.outputMode(mode).format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
