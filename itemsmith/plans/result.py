"""What a miner returns: levels, counters and times."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

RESULT = "k int, itemset string, support bigint"
SEPARATOR = "|"
#: Names that a plan may hold as a literal.
LITERAL_NAMES = 256


@dataclass
class Timings:
    """Seconds of the three parts of mining, of conversion, and of all but conversion."""

    transfer: float = 0.0
    candidate: float = 0.0
    counting: float = 0.0
    conversion: float = 0.0
    total: float = 0.0

    @contextmanager
    def spent(self, part: str):
        start = time.perf_counter()
        try:
            yield
        finally:
            setattr(self, part, getattr(self, part) + time.perf_counter() - start)

    @contextmanager
    def counted(self, work):
        """Of the time inside, what the busiest task's kernels took is counting; the rest is sending, waiting and collecting."""
        start, before = time.perf_counter(), work.kernel
        try:
            yield
        finally:
            wall = time.perf_counter() - start
            kernel = min(wall, work.kernel - before)
            self.counting, self.transfer = self.counting + kernel, self.transfer + wall - kernel

    @property
    def counting_share(self) -> float:
        return self.counting / self.total if self.total else 0.0


@dataclass
class LevelCount:
    k: int
    joined: int
    candidates: int
    frequent: int


@dataclass
class MiningResult:
    """``levels``: (k, items ARRAY<INT>, support). ``frame``: the public form with item names."""

    frame: DataFrame
    counters: list[LevelCount]
    timings: Timings
    n: int
    count: int
    sent: dict[str, int] = field(default_factory=lambda: {"broadcast_bytes": 0, "received_bytes": 0, "rows_collected": 0})
    bits: np.ndarray | None = None  # the transactions, if subtrees of them are walked while ``frame`` is read

    def level_counts(self, spark: SparkSession) -> DataFrame:
        rows = [(c.k, c.joined, c.candidates, c.frequent) for c in self.counters]
        return spark.createDataFrame(rows, "k int, joined bigint, candidates bigint, frequent bigint")


def named(levels: DataFrame, dictionary: DataFrame, names: list[str] | None = None) -> DataFrame:
    """(k, itemset, support) of (items, support). A few names are a literal; else each item meets the dictionary."""
    if names is not None and len(names) <= LITERAL_NAMES:
        array = F.lit(names) if names else F.array().cast("array<string>")
        label = F.array_join(F.transform("items", lambda i: F.get(array, i)), SEPARATOR)
        return levels.select(F.size("items").cast("int").alias("k"), label.alias("itemset"), F.col("support").cast("long").alias("support"))
    keyed = levels.withColumn("_id", F.monotonically_increasing_id()).select("_id", "items", "support", F.explode("items").alias("item_id"))
    met = keyed.join(dictionary.select("item_id", "item"), "item_id").groupBy("_id", "items", "support").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("item_id", "item"))), lambda s: s["item"]), SEPARATOR).alias("itemset"))
    return met.select(F.size("items").cast("int").alias("k"), "itemset", F.col("support").cast("long").alias("support"))


def from_arrays(spark: SparkSession, levels: list[tuple[np.ndarray, np.ndarray]], names: list[str]) -> DataFrame:
    """The public form of (itemsets, supports) held on the driver."""
    table, parts = np.array(names, object), []
    for items, supports in levels:
        if len(items):
            text = table[items[:, 0]]
            for k in range(1, items.shape[1]):
                text = text + SEPARATOR + table[items[:, k]]
            parts.append(pa.table({"k": pa.array(np.full(len(items), items.shape[1]), pa.int32()), "itemset": pa.array(text, pa.string()), "support": pa.array(supports, pa.int64())}))
    return spark.createDataFrame(pa.concat_tables(parts), RESULT) if parts else spark.createDataFrame([], RESULT)
