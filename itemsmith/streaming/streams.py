"""Streams of transactions: windowed counts, additive mining of micro-batches, running heavy items."""

from __future__ import annotations

import threading
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.session import cut

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """A stream over a folder of event files."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(path)


def window_of(kind: str):
    """tumbling: an hour; sliding: two hours, each hour; session: a gap of 30 minutes for each user."""
    if kind == "tumbling":
        return F.window("ts", "1 hour")
    if kind == "sliding":
        return F.window("ts", "2 hours", "1 hour")
    if kind == "session":
        return F.session_window("ts", "30 minutes")
    raise ValueError(f"no window is named {kind}")


def stream_item_counts(events: DataFrame, kind: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """(start, end, item, events) for each window and item; works on streams, where rows later than ``late`` are dropped, and on tables."""
    source = events.withWatermark("ts", late) if events.isStreaming else events
    counted = source.groupBy(window_of(kind).alias("span"), F.col("user_id").cast("string").alias("item")).agg(F.count("*").alias("events"))
    return counted.select(F.col("span.start").alias("start"), F.col("span.end").alias("end"), "item", "events")


def distinct_in_stream(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events without repeats of their id, with state kept only as long as the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


class StreamMiner:
    """Mining that goes on: supports add up over disjoint transactions, so each batch's new pairs are appended and the levels are refreshed.

    Transactions are hours; a batch may add to an hour that is already known, so its pairs are compared with the parts whose hours overlap its own, and no others.
    """

    def __init__(self, spark: SparkSession, min_support=None, min_count: int | None = None, max_k: int | None = 3):
        self.spark, self.min_support, self.min_count, self.max_k = spark, min_support, min_count, max_k
        self.parts: list[tuple[str, str, DataFrame]] = []  # (first hour, last hour, pairs that no other part has)
        self.batches, self.lock = 0, threading.Lock()

    def add(self, batch: DataFrame, _id: int = 0) -> None:
        with self.lock:
            hour = F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss")
            new = cut(batch.select(hour.alias("tid"), F.col("user_id").cast("string").alias("item")).where("tid is not null and item is not null").distinct())
            first, last = new.agg(F.min("tid"), F.max("tid")).first()
            self.batches += 1
            if first is None:
                return
            known = [p for f, l, p in self.parts if f <= last and first <= l]
            if known:
                new = cut(new.join(reduce(DataFrame.unionByName, known).where(F.col("tid").between(first, last)), ["tid", "item"], "left_anti"))
            self.parts.append((first, last, new))

    @property
    def pairs(self) -> DataFrame | None:
        return reduce(DataFrame.unionByName, [p for _, _, p in self.parts]) if self.parts else None

    def result(self):
        from ..plans.miners import mine_prefix_tree

        if self.pairs is None:
            raise ValueError("no batch has come")
        return mine_prefix_tree(self.pairs, self.min_support, self.min_count, max_k=self.max_k)


def stream_mine(stream: DataFrame, checkpoint: str, min_support=None, min_count: int | None = None, max_k: int | None = 3):
    """Runs a stream to its end through a StreamMiner and returns it."""
    miner = StreamMiner(stream.sparkSession, min_support, min_count, max_k)
    query = stream.writeStream.foreachBatch(lambda df, i: miner.add(df, i)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return miner


def heavy_users(events: DataFrame, k: int = 3, late: str = "1 hour") -> DataFrame:
    """(user_id, event_type, events): running top types of each user. State holds the counts of all types of a user."""
    schema = "user_id bigint, event_type string, events bigint"

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        counts = dict(zip(*state.get, strict=True)) if state.exists else {}
        for frame in frames:
            for name, n in frame["event_type"].value_counts().items():
                counts[name] = counts.get(name, 0) + int(n)
        kept = sorted(counts.items(), key=lambda x: (-x[1], x[0]))
        state.update(([x[0] for x in kept], [x[1] for x in kept]))
        top = kept[:k]
        yield pd.DataFrame({"user_id": [key[0]] * len(top), "event_type": [x[0] for x in top], "events": np.array([x[1] for x in top], np.int64)})

    return events.withWatermark("ts", late).select("user_id", "ts", "event_type").groupBy("user_id").applyInPandasWithState(step, schema, "types array<string>, counts array<bigint>", "update", "NoTimeout")


def late_rows(events: DataFrame, watermark) -> DataFrame:
    """Rows that a stream whose watermark has passed would drop, counted by hour."""
    return events.where(F.col("ts") < F.lit(watermark)).groupBy(F.date_trunc("hour", "ts").alias("hour")).agg(F.count("*").alias("late"))


