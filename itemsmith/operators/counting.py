"""Support counting: candidates go to the bit rows, one vector of counts leaves each task."""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import popcount_table
from . import kernels
from .layout import STORE, BitmapStore, packed, store_batch, unpack

#: Candidates whose counts travel as one value.
COUNT_BLOCK = 1 << 16
#: Pairs that are counted at once: 128 MB of counts.
PAIR_BLOCK = 1 << 24
#: Candidates that are shipped at once, by the bytes of their items.
SHIP_BYTES = 256 << 20
#: Bytes of carried bit rows that a task makes, sends and reads at once.
PIECE_BYTES = 8 << 20
#: Bytes of a level's carried bit rows, in all segments, that are kept. The rows of a larger level are made again from those before, where they are read.
KEPT_BYTES = 64 << 20


@dataclass
class Work:
    """What counting takes apart from sending: seconds of the busiest task's kernels, and bytes that came back."""

    kernel: float = 0.0
    received: int = 0


#: The block in which tasks send the nanoseconds of their kernels.
CLOCK = -1


def totals(frame: DataFrame) -> DataFrame:
    """Totals of (block, counts binary) over tasks, block by block on the executors."""

    def add(table: pa.Table) -> pa.Table:
        parts = [np.frombuffer(c, np.int64) for c in table.column("counts").to_pylist()]
        total = max(parts, key=lambda p: p[0]) if table.column("block")[0].as_py() == CLOCK else sum(parts)
        return pa.table({"block": table.column("block")[:1], "counts": pa.array([total.tobytes()], pa.binary())})

    return frame.groupBy("block").applyInArrow(add, f"block {frame.schema['block'].dataType.simpleString()}, counts binary")


def summed(frame: DataFrame, size: int, work: Work | None = None) -> np.ndarray:
    """The totals on the driver: 8 bytes for each candidate."""
    out, work = np.zeros(size, np.int64), work or Work()
    for block, counts in totals(frame).collect():
        part = np.frombuffer(bytes(counts), np.int64)
        if block == CLOCK:
            work.kernel += int(part[0]) / 1e9
        else:
            out[block * COUNT_BLOCK : block * COUNT_BLOCK + len(part)] = part
            work.received += part.nbytes
    return out


def emit(total: np.ndarray, start: int | None = None):
    """Blocks of a task's counts, and the time since ``start``."""
    if start is not None:
        yield pa.RecordBatch.from_arrays([pa.array([CLOCK], pa.int32()), pa.array([np.int64(time.perf_counter_ns() - start).tobytes()], pa.binary())], ["block", "counts"])
    for block in range(-(-len(total) // COUNT_BLOCK)):
        part = total[block * COUNT_BLOCK : (block + 1) * COUNT_BLOCK]
        if part.any():
            yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([part.tobytes()], pa.binary())], ["block", "counts"])


def counted(store: BitmapStore, size: int, of_segment, work: Work | None = None) -> np.ndarray:
    """Sum of ``of_segment(ids, matrix)`` over all segments; a task sums its own first."""
    return summed(count_blocks(store, size, of_segment), size, work)


def count_blocks(store: BitmapStore, size: int, of_segment) -> DataFrame:
    def run(batches):
        total, start = np.zeros(size, np.int64), time.perf_counter_ns()
        for batch in batches:
            for i in range(len(batch)):
                total += of_segment(*unpack(batch.slice(i, 1).to_pylist()[0]))
        yield from emit(total, start)

    return store.frame.mapInArrow(run, "block int, counts binary")


def pair_counts(store: BitmapStore, counter: str, start: int, stop: int, work: Work | None = None) -> np.ndarray:
    """Supports of the pairs of the store's rows whose first is in a range, in the order of ``kernels.pair_ids``."""
    rows = store.rows
    size = sum(rows - 1 - i for i in range(start, min(stop, rows - 1)))
    return counted(store, size, lambda ids, matrix: kernels.count_pairs(kernels.full_matrix(ids, matrix, rows), kernels.counter(counter), start, stop), work)


def count_candidates(spark: SparkSession, store: BitmapStore, candidates: np.ndarray, counter: str, work: Work | None = None) -> np.ndarray:
    """Supports of the candidates (rows of the store's last level, any number of columns). They are broadcast in parts of a bounded size."""
    step, found, rows, made = max(1, SHIP_BYTES // (4 * candidates.shape[1])), [], store.rows, store.made
    for at in range(0, len(candidates), step):
        shipped = spark.sparkContext.broadcast(np.ascontiguousarray(candidates[at : at + step]))
        try:
            found.append(counted(store, len(shipped.value), lambda ids, matrix, s=shipped: kernels.count_made(kernels.full_matrix(ids, matrix, rows), [m.value for m in made], s.value, kernels.counter(counter)), work))
        finally:
            shipped.unpersist()
    return np.concatenate(found) if found else np.zeros(0, np.int64)


def advance(spark: SparkSession, store: BitmapStore, parents: np.ndarray) -> BitmapStore:
    """The store of the next level: a row for each frequent child, the AND of its parents' rows (or of its items', in a store of items).

    A level of at most KEPT_BYTES is stored. A segment is made and kept as pieces of some of its words, so that no task holds a level's rows of a whole segment; supports add
    up over pieces as well. Of a larger level the parents alone are kept, from which tasks make the rows that they read: the store has the same frame.
    """
    rows, size, steps = store.rows, len(parents), (*store.made, spark.sparkContext.broadcast(np.ascontiguousarray(parents)))
    if size * (store.n // 8) > KEPT_BYTES:
        return replace(store, made=steps)
    step = piece_words(size)

    def run(batches):
        for batch in batches:
            for j in range(len(batch)):
                segment = batch.slice(j, 1).to_pylist()[0]
                full = kernels.full_matrix(*unpack(segment), rows)
                for at in range(0, segment["words"], step):
                    part = np.ascontiguousarray(full[:, at : at + step])
                    made = kernels.made_rows(part, [s.value for s in steps], np.arange(size))
                    held, width = np.flatnonzero(made.any(1)), part.shape[1]
                    n = max(0, min(segment["n"] - at * 64, width * 64))
                    yield store_batch([packed(segment["segment"], n, width, held, made if len(held) == size else made[held])])

    return BitmapStore(store.frame.mapInArrow(run, STORE), size, store.n, min(step, store.words))


def piece_words(rows: int) -> int:
    """Words of a piece of a segment, an even number, whose rows take PIECE_BYTES at most."""
    return max(2, PIECE_BYTES // (16 * max(1, rows)) * 2)


def pair_supports(lists: DataFrame, count: int) -> DataFrame:
    """(left, right, support) of the pairs with at least ``count``, from (tid, ids) lists: each list makes its own pairs, and partial sums shrink them before they are shuffled."""
    firsts = lists.where(F.size("ids") > 1).select("ids", F.posexplode("ids").alias("at", "left"))
    pairs = firsts.select("left", F.explode(F.slice("ids", F.col("at") + 2, F.greatest(F.size("ids"), F.lit(1)))).alias("right"))
    return pairs.groupBy("left", "right").agg(F.count("*").alias("support")).where(F.col("support") >= count)


def ones_of_words(rows: DataFrame, column: str) -> DataFrame:
    """(value, ones, words) of the 16-bit words of a column of 64-bit numbers, ones by the table of all such words; each task adds up its own first."""

    def run(batches):
        table, found = popcount_table(), np.zeros(1 << 16, np.int64)
        for batch in batches:
            numbers = batch.column(0).drop_null().to_numpy(zero_copy_only=False)
            found += np.bincount(np.ascontiguousarray(numbers, np.int64).view(np.uint16), minlength=1 << 16)
        at = np.flatnonzero(found)
        yield pa.RecordBatch.from_pydict({"value": at.astype(np.int32), "ones": table[at].astype(np.int32), "words": found[at]})

    parts = rows.select(F.col(column).cast("long")).mapInArrow(run, "value int, ones int, words bigint")
    return parts.groupBy("value", "ones").agg(F.sum("words").alias("words"))


def count_codegen(words: DataFrame, candidates: DataFrame) -> DataFrame:
    """(child, support): word rows of both parents joined and counted in generated code."""
    left = words.withColumnsRenamed({"row_id": "left", "word": "l"})
    right = words.withColumnsRenamed({"row_id": "right", "word": "r"})
    joined = left.join(candidates, "left").join(right, ["right", "segment", "word_no"])
    return joined.groupBy("child").agg(F.sum(F.bit_count(F.col("l").bitwiseAND(F.col("r")))).alias("support"))


def count_pairs_codegen(words: DataFrame) -> DataFrame:
    """(left, right, support) of all pairs of rows, by the same counting: word rows that meet in a word, joined and counted in generated code."""
    left = words.withColumnsRenamed({"row_id": "left", "word": "l"})
    right = words.withColumnsRenamed({"row_id": "right", "word": "r"})
    joined = left.join(right, ["segment", "word_no"]).where(F.col("left") < F.col("right"))
    return joined.groupBy("left", "right").agg(F.sum(F.bit_count(F.col("l").bitwiseAND(F.col("r")))).alias("support"))


def advance_codegen(words: DataFrame, candidates: DataFrame) -> DataFrame:
    """Word rows of the children, without words that are zero."""
    left = words.withColumnsRenamed({"row_id": "left", "word": "l"})
    right = words.withColumnsRenamed({"row_id": "right", "word": "r"})
    joined = left.join(candidates, "left").join(right, ["right", "segment", "word_no"])
    return joined.select(F.col("child").alias("row_id"), "segment", "word_no", F.col("l").bitwiseAND(F.col("r")).alias("word")).where("word <> 0")


def count_sql_bitmaps(bitmaps: DataFrame, candidates: DataFrame) -> DataFrame:
    """(child, support) with Spark's bitmap functions: ``bitmap_and_agg`` over the item bitmaps of a candidate. ``candidates`` are (child, item_id) rows with size."""
    meets = bitmaps.join(candidates, "item_id").groupBy("child", "size", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("held"))
    return meets.where(F.col("held") == F.col("size")).groupBy("child").agg(F.sum(F.bitmap_count("bits")).alias("support"))


def count_by_join(lists: DataFrame, candidates: DataFrame) -> DataFrame:
    """(child, support) without a tree: candidates meet the lists that hold their first item, and must be contained. ``candidates`` are (child, items)."""
    pairs = lists.select("ids", F.explode("ids").alias("first")).join(candidates.withColumn("first", F.get("items", F.lit(0))), "first")
    return pairs.where(F.size(F.array_except("items", "ids")) == 0).groupBy("child").agg(F.count("*").alias("support"))
