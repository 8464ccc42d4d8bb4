"""Candidate generation on tables: prefix joins and the all-subsets prune.

A level is (items ARRAY<INT>, ...) in ascending item order. In bitmap form an
itemset is an array of 64-bit words over item ids, and its prefix is the bitmap
without its highest bit.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.measures import row_words


def item_bits(items: Column, width: int) -> Column:
    """Bitmap of an item list over ``width`` items, padded to 128 bits."""
    words = F.sequence(F.lit(0), F.lit(row_words(width) - 1))
    return F.transform(words, lambda w: F.aggregate(F.filter(items, lambda i: F.floor(i / 64) == w), F.lit(0).cast("long"), lambda a, i: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (i % 64).cast("int")))))


def union(left: Column, right: Column) -> Column:
    """Bitmap with the items of both."""
    return F.zip_with(left, right, lambda a, b: a.bitwiseOR(b))


def bits_to_items(bits: Column) -> Column:
    """Ascending items of a bitmap."""
    per_word = F.transform(bits, lambda w, k: F.transform(F.filter(F.sequence(F.lit(0), F.lit(63)), lambda b: F.call_function("getbit", w, b) == 1), lambda b: (k * 64 + b).cast("int")))
    return F.flatten(per_word)


def split(level: DataFrame) -> DataFrame:
    """Adds prefix (all items but the last) and last."""
    return level.withColumn("prefix", F.slice("items", 1, F.size("items") - 1)).withColumn("last", F.element_at("items", -1))


def join_equi(level: DataFrame) -> DataFrame:
    """(items, left_id, right_id) of all joins of equal prefix, by a self-join on the prefix."""
    a = split(level).select("prefix", F.col("last").alias("l"), F.col("row_id").alias("left_id"))
    b = split(level).select("prefix", F.col("last").alias("r"), F.col("row_id").alias("right_id"))
    return a.join(b, "prefix").where("l < r").select(F.concat("prefix", F.array("l", "r")).alias("items"), "left_id", "right_id")


def join_bitmaps(level: DataFrame) -> DataFrame:
    """(bits, items, left_id, right_id): the join on bitmaps. ``level`` has bits; equal prefixes are equal bitmaps without the highest bit, and a candidate is the OR of two."""
    last = F.element_at("items", -1)
    bare = F.transform("bits", lambda w, k: F.when(k == F.floor(last / 64), w.bitwiseAND(F.bitwise_not(F.call_function("shiftleft", F.lit(1).cast("long"), (last % 64).cast("int"))))).otherwise(w))
    keyed = level.select("bits", bare.alias("prefix"), last.alias("last"), "row_id")
    a = keyed.select("prefix", F.col("bits").alias("l_bits"), F.col("last").alias("l"), F.col("row_id").alias("left_id"))
    b = keyed.select("prefix", F.col("bits").alias("r_bits"), F.col("last").alias("r"), F.col("row_id").alias("right_id"))
    joined = a.join(b, "prefix").where("l < r").select(union(F.col("l_bits"), F.col("r_bits")).alias("bits"), "left_id", "right_id")
    return joined.withColumn("items", bits_to_items(F.col("bits")))


#: Rows of a run whose pairs one task makes, with all rows after them.
RUN_BLOCK = 512


def join_sorted_run(level: DataFrame, size: int = RUN_BLOCK) -> DataFrame:
    """The same joins from runs: the sorted lasts of a prefix pair with those after them. A long run is dealt in blocks of left rows, each with the rows after it."""

    def run(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("last").to_numpy())
        last, ids, own = (table.column(c).to_numpy()[order] for c in ("last", "row_id", "own"))
        i, j = np.nonzero(np.triu(np.ones((int(own.sum()), len(last)), bool), 1))  # the block's own rows come first
        prefix = table.column("prefix")[0].as_py()
        return pa.table({"items": pa.array([[*prefix, a, b] for a, b in zip(last[i].tolist(), last[j].tolist(), strict=True)], pa.list_(pa.int32())), "left_id": ids[i], "right_id": ids[j]})

    place = F.row_number().over(Window.partitionBy("prefix").orderBy("last")) - 1
    rows = split(level).select("prefix", "last", F.col("row_id").cast("long").alias("row_id"), F.floor(place / size).alias("at"))
    dealt = rows.select("prefix", "last", "row_id", "at", F.explode(F.sequence(F.lit(0).cast("long"), F.col("at"))).alias("block"))
    dealt = dealt.withColumn("own", (F.col("block") == F.col("at")).cast("int")).drop("at")
    return dealt.groupBy("prefix", "block").applyInArrow(run, "items array<int>, left_id bigint, right_id bigint")


def subsets(level: DataFrame, every: bool = True) -> DataFrame:
    """Adds subset: each itemset without one item. With ``every`` unset the two parents are left out."""
    size = F.size("items")
    ends = size if every else size - 2
    made = F.transform(F.sequence(F.lit(1), ends), lambda i: F.concat(F.slice("items", F.lit(1), i - 1), F.slice("items", i + 1, F.size("items"))))
    return level.where(ends >= 1).withColumn("subset", F.explode(made))


def prune_semi_join(candidates: DataFrame, level: DataFrame, key: str = "cand_id") -> DataFrame:
    """Candidates whose other subsets are all in the level: those with a missing one are found by an anti-join and leave."""
    tried = subsets(candidates.select(key, "items"), every=False)
    violators = tried.join(level.select(F.col("items").alias("subset")), "subset", "left_anti").select(key).distinct()
    return candidates.join(violators, key, "left_anti")


def bit_rows(items: np.ndarray, width: int) -> np.ndarray:
    """Itemsets (rows of items) as rows of bytes, padded to 128 bits. Item 0 is the first bit."""
    rows = np.zeros((len(items), row_words(width) * 8), np.uint8)
    flip_bits(rows, items)
    return rows


def flip_bits(rows: np.ndarray, items: np.ndarray) -> None:
    """Turn over the bits of the items, some of each row."""
    for column in (items if items.ndim == 2 else items[:, None]).T:
        rows[np.arange(len(rows)), column >> 3] ^= (128 >> (column & 7)).astype(np.uint8)


def as_keys(rows: np.ndarray) -> np.ndarray:
    """Rows of bits as values that compare as a whole. They are turned over, so that itemsets of one size sort as their items do."""
    return (~rows).view(f"S{rows.shape[1]}").ravel()


def all_subsets_in(bits: np.ndarray, items: np.ndarray, level: np.ndarray) -> np.ndarray:
    """Whether a candidate's subsets beside its parents are in the level, by binary search among the sorted bitmaps ``level`` (see as_keys)."""
    good = np.ones(len(items), bool)
    for drop in range(items.shape[1] - 2):
        open_rows = np.flatnonzero(good)
        part = bits[open_rows].copy()
        flip_bits(part, items[open_rows, drop])
        key = as_keys(part)
        good[open_rows] = level[np.minimum(np.searchsorted(level, key), len(level) - 1)] == key
    return good


@dataclass
class LocalLevel:
    """A level of a bounded size as sorted bitmaps, with the joins of equal prefix bitmaps, their unions and the prune by binary search."""

    items: np.ndarray
    width: int

    def __post_init__(self):
        self.bits = bit_rows(self.items, self.width)

    def candidates(self, prune: bool = True) -> tuple[np.ndarray, int]:
        """(items of the candidates in order, number of joins)."""
        prefix = self.bits.copy()
        flip_bits(prefix, self.items[:, -1])
        run = np.cumsum(np.append(True, as_keys(prefix)[1:] != as_keys(prefix)[:-1])) if len(prefix) else np.empty(0, int)
        end = np.searchsorted(run, run, "right")
        later = end - np.arange(len(run)) - 1
        left = np.repeat(np.arange(len(run)), later)
        right = left + 1 + (np.arange(len(left)) - np.repeat(np.cumsum(later) - later, later))
        items = np.concatenate([self.items[left], self.items[right][:, -1:]], axis=1)
        if prune and len(items):
            items = items[all_subsets_in(self.bits[left] | self.bits[right], items, as_keys(self.bits))]
        return items, len(left)


def prune_binary_search(candidates: DataFrame, level: np.ndarray, width: int) -> DataFrame:
    """The same by binary searches among the sorted bitmaps of the level (itemsets in order), broadcast to the tasks."""
    shipped = candidates.sparkSession.sparkContext.broadcast(as_keys(bit_rows(level, width)))
    place = candidates.columns.index("items")

    def run(batches):
        for batch in batches:
            if len(batch):
                items = np.array(batch.column(place).to_pylist(), np.int64)
                yield batch.filter(pa.array(all_subsets_in(bit_rows(items, width), items, shipped.value)))

    return candidates.mapInArrow(run, candidates.schema)
