"""Baskets and supports over event time, for batches and streams alike, and mining of closed windows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Thresholds


def stream_events(spark: SparkSession, path: str, schema) -> DataFrame:
    return spark.readStream.schema(schema).parquet(path)


def timed(events: DataFrame, late: str | None = None) -> DataFrame:
    """Events with a real timestamp; ``late`` says how long a stream waits for them."""
    out = events.withColumn("ts", F.col("ts").cast("timestamp"))
    return out.withWatermark("ts", late) if late else out


def window_baskets(events: DataFrame, length: str, slide: str | None = None, late: str | None = None, item: str = "event_type") -> DataFrame:
    """(user_id, start, items) of tumbling or sliding windows."""
    at = F.window("ts", length, slide) if slide else F.window("ts", length)
    out = timed(events, late).groupBy("user_id", at.alias("w")).agg(F.array_sort(F.collect_set(item)).alias("items"))
    return out.select("user_id", F.col("w.start").alias("start"), "items")


def sessions(events: DataFrame, gap: str, late: str | None = None, item: str = "event_type") -> DataFrame:
    out = timed(events, late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.array_sort(F.collect_set(item)).alias("items"))
    return out.select("user_id", F.col("w.start").alias("start"), "items")


def item_support_by_window(events: DataFrame, length: str, late: str | None = None, item: str = "event_type") -> DataFrame:
    out = timed(events, late).groupBy(F.col(item).alias("item"), F.window("ts", length).alias("w")).agg(F.count("*").alias("s"))
    return out.select("item", F.col("w.start").alias("start"), "s")


def first_seen(events: DataFrame, late: str) -> DataFrame:
    """Events whose event_id repeats within the watermark's delay are dropped."""
    return timed(events, late).dropDuplicatesWithinWatermark(["event_id"])


def observed(events: DataFrame, name: str = "events") -> DataFrame:
    """The stream as it is; its progress reports how many rows came, how many had no time, and the latest time."""
    late = F.count_if(F.col("ts").isNull()).alias("without_time")
    return events.observe(name, F.count("*").alias("rows"), late, F.max("ts").alias("latest"))


def late_rows(progress: list) -> int:
    """Rows dropped because their time lay behind the watermark, over a query's reported progress."""
    return sum(op["numRowsDroppedByWatermark"] for p in progress for op in p["stateOperators"])


def decaying_supports(events: DataFrame, half_life: float, late: str, item: str = "event_type") -> DataFrame:
    """(item, at, support) for each item whenever rows of it come: its count, halved for each ``half_life`` seconds since.

    The state of an item is two numbers. Rows of one batch are taken in order of time; a row older than the state counts
    with the weight it has by then, so the order of arrival changes nothing but when it counts.
    """

    def step(key: tuple, frames, state) -> Iterator[pd.DataFrame]:
        value, at = state.get if state.exists else (0.0, None)
        for frame in frames:
            times = frame["ts"].to_numpy().astype("datetime64[us]").astype("int64") / 1e6
            last = max([t for t in (at, times.max() if len(times) else None) if t is not None])
            if at is not None:
                value *= 0.5 ** ((last - at) / half_life)
            value, at = value + float((0.5 ** ((last - times) / half_life)).sum()), last
        state.update((value, at))
        yield pd.DataFrame({"item": [key[0]], "at": [at], "support": [value]})

    rows = timed(events, late).select(F.col(item).alias("item"), "ts")
    return rows.groupBy("item").applyInPandasWithState(step, "item string, at double, support double", "value double, at double", "update", "NoTimeout")


def mine_closed_windows(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, engine: Callable, path: str, checkpoint: str):
    """Starts a query that mines the baskets of each micro-batch (a closed window's rows come in one) and appends its heavy sets.

    A batch writes its own folder and overwrites it when it is run again, so results are the same after a restart.
    """

    def mine(batch: DataFrame, number: int) -> None:
        batch = batch.withColumn("tid", F.xxhash64("user_id", "start"))
        starts = [r["start"] for r in batch.select("start").distinct().orderBy("start").collect()]  # closed windows of this batch
        for at in starts:
            found = engine(batch.filter(F.col("start") == F.lit(at)).select("tid", "items"), weights, thresholds)
            found.withColumn("start", F.lit(at)).write.mode("overwrite").parquet(f"{path}/batch={number}/at={int(at.timestamp())}")

    return baskets.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(mine)
