"""Transaction layouts: dictionary, horizontal and vertical lists, and the segmented bitmap store.

A segment holds about ``segment_bits`` transactions, dealt by a hash of their
tid, and is one row: its items' bit rows in one binary. Supports add up over
segments, so bits are shuffled once, when the store is built.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.measures import ROW_BITS, row_words
from ..functions.session import bounded, dense_ids

#: Bits of one segment's matrix, about: 64 MB.
MATRIX_BITS = 1 << 29
#: (tid, item) rows of one segment, about, which the task that builds it holds: some 100 MB.
SEGMENT_PAIRS = 1 << 23
DENSE, SPARSE, RUNS = 0, 1, 2


def to_long(horizontal: DataFrame) -> DataFrame:
    return horizontal.select("tid", F.explode("items").alias("item"))


def to_horizontal(pairs: DataFrame) -> DataFrame:
    """(tid, items) with the items of a transaction in ascending order."""
    return pairs.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def to_vertical(pairs: DataFrame) -> DataFrame:
    """(item, tids). For small data and tests: an item's list is one value."""
    return pairs.groupBy("item").agg(F.array_sort(F.collect_set("tid")).alias("tids"))


def transactions(db: DataFrame) -> int:
    return db.select("tid").distinct().count()


def item_supports(db: DataFrame) -> DataFrame:
    return db.groupBy("item").agg(F.count("*").alias("support"))


def frequent_items(db: DataFrame, count: int) -> DataFrame:
    """(item_id, item, support) of the items with at least ``count`` transactions, ids in the items' binary order."""
    return dense_ids(item_supports(db).where(F.col("support") >= count), "item", "item_id").select("item_id", "item", "support")


def encode(db: DataFrame, dictionary: DataFrame, size: int) -> DataFrame:
    """(tid, item_id) of the dictionary's items; the others go before anything is built."""
    return db.join(bounded(dictionary.select("item", "item_id"), size, 100), "item").select("tid", "item_id")


def encoded_lists(pairs: DataFrame) -> DataFrame:
    """(tid, ids) in ascending order."""
    return pairs.groupBy("tid").agg(F.array_sort(F.collect_list("item_id")).alias("ids"))


def pack(positions: np.ndarray, words: int) -> np.ndarray:
    bits = np.zeros(words * 64, np.uint8)
    bits[positions] = 1
    return np.packbits(bits, bitorder="little").view(np.uint64)


def contain(row: np.ndarray, encoding: str) -> tuple[int, bytes]:
    """A bit row in the smallest container: dense words, sorted positions or runs."""
    dense = row.tobytes()
    if encoding == "dense":
        return DENSE, dense
    at = np.flatnonzero(np.unpackbits(row.view(np.uint8), bitorder="little")).astype(np.uint32)
    sparse = at.tobytes()
    if encoding == "sparse":
        return SPARSE, sparse
    breaks = np.flatnonzero(np.diff(at) != 1)
    runs = np.stack([at[np.append(0, breaks + 1)], at[np.append(breaks, len(at) - 1)]]).tobytes() if len(at) else b""
    return min([(DENSE, dense), (SPARSE, sparse), (RUNS, runs)], key=lambda x: (len(x[1]), x[0]))


def restore(tag: int, payload: bytes, words: int) -> np.ndarray:
    if tag == DENSE:
        return np.frombuffer(payload, np.uint64)
    at = np.frombuffer(payload, np.uint32)
    if tag == RUNS:
        start, end = at.reshape(2, -1)
        at = np.concatenate([np.arange(s, e + 1) for s, e in zip(start, end, strict=True)]) if len(start) else at
    return pack(at, words)


def segment_bits_for(items: int, n: int, pairs: int | None = None) -> int:
    """Transactions of a segment, a multiple of 128: as many as keep its matrix within MATRIX_BITS and its rows, by their average, within SEGMENT_PAIRS."""
    most = MATRIX_BITS // max(1, items)
    if pairs:
        most = min(most, SEGMENT_PAIRS * n // pairs)
    most = max(1, most // ROW_BITS) * ROW_BITS
    return min(most, 1 << 20, max(ROW_BITS, -(-n // 8 // ROW_BITS) * ROW_BITS))


STORE = "segment int, n int, words int, ids binary, tags binary, sizes binary, payload binary"


@dataclass
class BitmapStore:
    """Rows of STORE, one for each segment; ``rows`` bit rows with ids 0, 1, ...

    ``made``: broadcast parents of levels whose bit rows are not stored. Each has its parents' rows in the level before, the first in the stored ones.
    """

    frame: DataFrame
    rows: int
    n: int
    words: int = 1 << 14  # of a bit row in the largest segment, about
    made: tuple = ()

    def save(self, path: str) -> None:
        self.frame.write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str, rows: int, n: int) -> BitmapStore:
        return BitmapStore(spark.read.parquet(path), rows, n)

    def persist(self) -> BitmapStore:
        self.frame = self.frame.persist(StorageLevel.MEMORY_AND_DISK)
        return self

    def release(self) -> None:
        self.frame.unpersist()

    def ones(self) -> DataFrame:
        """(item_id, ones) from the stored bits."""

        def run(batches):
            for batch in batches:
                for segment in batch.to_pylist():
                    ids, matrix = unpack(segment)
                    yield pa.RecordBatch.from_pydict({"item_id": ids, "ones": np.bitwise_count(matrix).sum(1, dtype=np.int64)})

        return self.frame.mapInArrow(run, "item_id int, ones bigint").groupBy("item_id").agg(F.sum("ones").alias("ones"))

    def stored_bytes(self) -> int:
        return self.frame.agg(F.coalesce(F.sum(F.octet_length("payload")), F.lit(0))).first()[0]

    def word_rows(self) -> DataFrame:
        """(row_id, segment, word_no, word) of the words that are not zero, for plans in generated code."""

        def run(batches):
            for batch in batches:
                for segment in batch.to_pylist():
                    ids, matrix = unpack(segment)
                    row, at = np.nonzero(matrix)
                    yield pa.RecordBatch.from_pydict({"row_id": ids[row].astype(np.int64), "segment": np.full(len(row), segment["segment"], np.int32), "word_no": at.astype(np.int32), "word": matrix[row, at].view(np.int64)})

        return self.frame.mapInArrow(run, "row_id bigint, segment int, word_no int, word bigint")


def unpack(segment: dict) -> tuple[np.ndarray, np.ndarray]:
    """(ids, matrix of words) of a stored segment."""
    ids, tags, sizes = np.frombuffer(segment["ids"], np.int32), np.frombuffer(segment["tags"], np.uint8), np.frombuffer(segment["sizes"], np.int64)
    words, payload, ends = segment["words"], segment["payload"], np.cumsum(sizes)
    if not tags.any():
        return ids, np.frombuffer(payload, np.uint64).reshape(-1, words)
    rows = [restore(t, payload[e - s : e], words) for t, s, e in zip(tags, sizes, ends, strict=True)]
    return ids, np.array(rows, np.uint64).reshape(-1, words)


def packed(segment: int, n: int, words: int, ids: np.ndarray, matrix: np.ndarray, encoding: str = "dense") -> dict:
    """A row of STORE."""
    if encoding == "dense":
        tags, sizes, payload = np.zeros(len(ids), np.uint8), np.full(len(ids), words * 8, np.int64), matrix.tobytes()
    else:
        held = [contain(row, encoding) for row in matrix]
        tags, sizes, payload = np.array([t for t, _ in held], np.uint8), np.array([len(p) for _, p in held], np.int64), b"".join(p for _, p in held)
    return {"segment": segment, "n": n, "words": words, "ids": ids.astype(np.int32).tobytes(), "tags": tags.tobytes(), "sizes": sizes.tobytes(), "payload": payload}


def store_batch(rows: list[dict]) -> pa.RecordBatch:
    kinds = pa.schema([("segment", pa.int32()), ("n", pa.int32()), ("words", pa.int32()), *[(c, pa.binary()) for c in ("ids", "tags", "sizes", "payload")]])
    return pa.RecordBatch.from_pylist(rows, kinds)


def build_bitmap(pairs: DataFrame, items: int, n: int, segment_bits: int | None = None, encoding: str = "dense", size: int | None = None) -> BitmapStore:
    """The store of (tid, item_id) pairs, ``size`` in number. One shuffle by segment; positions are local to a segment."""
    bits = segment_bits or segment_bits_for(items, n, size)
    segments = max(1, -(-n // bits))

    def build(table: pa.Table) -> pa.Table:
        tids = table.column("tid").combine_chunks().dictionary_encode()
        at, ids = tids.indices.to_numpy(), table.column("item_id").to_numpy()
        held, count = np.unique(ids), len(tids.dictionary)
        words = row_words(count)
        flat = np.zeros((len(held), words * 8), np.uint8)
        # Bits of one byte are added up; each (tid, item) occurs once.
        np.bitwise_or.at(flat, (np.searchsorted(held, ids), at >> 3), (1 << (at & 7)).astype(np.uint8))
        return pa.Table.from_batches([store_batch([packed(table.column("segment")[0].as_py(), count, words, held, flat.view(np.uint64), encoding)])])

    dealt = pairs.select("tid", "item_id", F.pmod(F.xxhash64("tid"), F.lit(segments)).cast("int").alias("segment"))
    return BitmapStore(dealt.groupBy("segment").applyInArrow(build, STORE), items, n, row_words(min(bits, n)))


def builtin_bitmaps(pairs: DataFrame) -> DataFrame:
    """(item_id, bucket, bits) in Spark's own 32,768-bit bitmaps, over dense positions of the transactions."""
    numbered = dense_ids(pairs.select("tid").distinct(), "tid", "at")
    placed = pairs.join(numbered, "tid").select("item_id", (F.col("at").cast("long") + 1).alias("at"))
    return placed.groupBy("item_id", F.bitmap_bucket_number("at").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("at")).alias("bits"))
