"""Subtrees of the prefix tree, walked on the executors.

For databases of few transactions and many items, whose levels are more than a
driver holds while all transactions together are small: these are broadcast as rows
of bits, and the subtree below each item is grown by one task. The bit rows of a
subtree are cut to the transactions of its item, so most are a word or two long.
Levels are joined in blocks and descended block by block, so that a task holds a
block for each depth. Nothing passes the driver but the transactions.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator, Sequence
from itertools import chain
from math import comb

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of all transactions as bits that are broadcast.
WHOLE_BYTES = 32 << 20
#: Joins of a level that the driver makes itself.
DRIVER_JOINS = 1 << 22
#: Joins that are gathered at once, and itemsets of a block that is descended.
BLOCK = 1 << 16
#: Right siblings from which a row is joined alone, without gathering.
LONG_RUN = 64
#: Siblings from which their joins are sought by keys, and from which the keys have one transaction more.
KEYED, DEEPER = 512, 1 << 12
#: Joins with equal keys with which a keyed search is given up; a block of them is held at once.
KEY_JOINS = 1 << 24


def fits(n: int, m: int) -> bool:
    return n * (-(-m // 8)) <= WHOLE_BYTES


def transaction_bits(lists: DataFrame, m: int) -> np.ndarray:
    """(transactions, bytes over items) of (tid, ids) lists, on the driver."""
    width = -(-m // 8)

    def run(batches):
        for batch in batches:
            rows = np.zeros((len(batch), width), np.uint8)
            for row, ids in zip(rows, batch.column("ids"), strict=True):
                at = ids.values.to_numpy()
                np.bitwise_or.at(row, at >> 3, (128 >> (at & 7)).astype(np.uint8))
            yield pa.RecordBatch.from_arrays([pa.array([rows.tobytes()], pa.binary())], ["bits"])  # not a value for each transaction, which the driver would hold as objects

    held = lists.select("ids").mapInArrow(run, "bits binary").collect()
    return np.frombuffer(b"".join(r["bits"] for r in held), np.uint8).reshape(-1, width)


def total(parts: Iterator[np.ndarray]) -> np.ndarray:
    """The sum of counts of ones in words, which are bytes: up to three words a byte holds it."""
    out = next(parts)
    for at, part in enumerate(parts, 1):
        if at == 3:
            out = out.astype(np.int64)
        out += part
    return out


def children(items: np.ndarray, words: np.ndarray, count: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, int]]:
    """(items, bit rows, supports, joins) of the frequent joins of siblings, in blocks. Siblings are a run of rows with the same items but the last."""
    heads = np.flatnonzero(np.append(True, (items[1:, :-1] != items[:-1, :-1]).any(1)))
    sizes = np.diff(np.append(heads, len(items)))
    end = np.repeat(heads + sizes, sizes)
    later = end - np.arange(len(items)) - 1
    parts, held, joins, at = [], 0, 0, 0
    columns = np.ascontiguousarray(words.T)

    def flush():
        left, right, rows, supports = (np.concatenate(p) for p in zip(*parts, strict=True))
        return np.concatenate([items[left], items[right, -1:]], axis=1), rows, supports, joins

    while at < len(items):
        if later[at] >= LONG_RUN:
            ones = total(np.bitwise_count(column[at + 1 : end[at]] & column[at]) for column in columns)
            left, first, stop = None, at + 1, at + 1
        else:
            stop = at + 1
            made = int(later[at])
            while stop < len(items) and later[stop] < LONG_RUN and made + later[stop] <= BLOCK:
                made, stop = made + int(later[stop]), stop + 1
            more = later[at:stop]
            left = np.repeat(np.arange(at, stop), more)
            first = left + 1 + np.arange(len(left)) - np.repeat(np.cumsum(more) - more, more)
            ones = np.bitwise_count(words[left] & words[first])
            ones = ones[:, 0] if ones.shape[1] == 1 else ones.sum(1, dtype=np.int64)
        good = np.flatnonzero(ones >= count)
        joins += len(ones)
        if len(good):
            one, other = (np.full(len(good), at), good + first) if left is None else (left[good], first[good])
            parts.append((one, other, words[one] & words[other], ones[good].astype(np.int64)))
            held += len(good)
        at = stop
        if held >= BLOCK:
            yield flush()
            parts, held, joins = [], 0, 0
    if parts:
        yield flush()
    elif joins:
        yield np.empty((0, items.shape[1] + 1), np.int32), np.empty((0, words.shape[1]), np.uint64), np.empty(0, np.int64), joins


def keyed_joins(held: np.ndarray, words: np.ndarray, supports: np.ndarray, count: int) -> np.ndarray | None:
    """left * rows + right of the frequent joins of rows (rows x transactions, with their bits), in order; None if keys leave too many of them.

    Two rows that share ``count`` transactions share some ``deep`` of the first s - ``count`` + ``deep`` of each, s being the row's own: it may miss s - ``count`` of
    those alone. So rows with an equal choice of that many are compared. Rows of too many choices are compared with all.
    """
    n, h = held.shape
    deep, wide, shift = min(count, 4 if n >= DEEPER else 3), h.bit_length(), n.bit_length()
    if deep * wide + shift > 62:
        return None
    at, start = np.flatnonzero(held.view(bool)), np.cumsum(supports) - supports  # transactions of the rows, one row after the other
    order, keys, alone = np.argsort(supports.astype(np.uint16 if h < 1 << 16 else np.int64), kind="stable"), [], []
    bounds = np.flatnonzero(np.diff(supports[order], prepend=-1, append=-1))
    for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        rows = order[s:e]
        first = int(supports[rows[0]]) - count + deep
        chosen = comb(first, deep)
        if 2 * len(rows) * n < chosen * (3000 + 20 * len(rows)):  # about what either way takes
            alone.append(rows)
            continue
        of = [at[start[rows] + place] - rows * h for place in range(first)]
        made = [(place, of[place]) for place in range(first)]
        for _ in range(deep - 1):
            made = [(place, key << wide | of[place]) for last, key in made for place in range(last + 1, first)]
        keys += [key << shift | rows for _, key in made]
    alone = np.concatenate([np.empty(0, np.int64), *alone])
    keys = np.concatenate([np.empty(0, np.int64), *keys])
    keys.sort()
    key = keys >> shift
    keys &= (1 << shift) - 1  # rows
    heads = np.flatnonzero(key[1:] != key[:-1]) + 1
    runs = np.diff(heads, prepend=0, append=len(key))
    if int(np.dot(runs, runs - 1)) // 2 + len(alone) * n > min(n * (n - 1) // 16, KEY_JOINS):
        return None
    runs, heads = runs[runs > 1], np.append(0, heads)[runs > 1]
    entry = np.repeat(heads - np.cumsum(runs) + runs, runs) + np.arange(runs.sum())  # of rows whose key another has
    later = np.repeat(heads + runs, runs) - entry - 1
    made = np.cumsum(later)
    columns, found = np.ascontiguousarray(words.T), []
    cuts = [0, *np.unique(np.searchsorted(made, np.arange(BLOCK, made[-1], BLOCK)) + 1).tolist(), len(made)] if len(made) else []
    for s, e in zip(cuts[:-1], cuts[1:], strict=True):
        more = later[s:e]
        one = np.repeat(entry[s:e], more)
        other = keys[one + 1 + np.arange(len(one)) - np.repeat(np.cumsum(more) - more, more)]
        one = keys[one]
        good = np.flatnonzero(total(np.bitwise_count(c[one] & c[other]) for c in columns) >= count)
        found.append(one[good] * n + other[good])
    for row in alone.tolist():
        other = np.flatnonzero(total(np.bitwise_count(c & c[row]) for c in columns) >= count)
        other = other[other != row]
        found.append(np.minimum(other, row) * n + np.maximum(other, row))
    return np.unique(np.concatenate([np.empty(0, np.int64), *found]))


def joined_blocks(items: np.ndarray, words: np.ndarray, pairs: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, int]]:
    """As ``children`` gives them, from known joins of one run; joins are all that the run has."""
    n = len(items)
    joins, at = n * (n - 1) // 2, 0
    while at < len(pairs) or joins:
        stop = int(np.searchsorted(pairs, (pairs[min(at + BLOCK, len(pairs)) - 1] // n + 1) * n)) if len(pairs) else 0  # a left row's joins stay together
        left, right = np.divmod(pairs[at:stop], n)
        both = words[left] & words[right]
        yield np.concatenate([items[left], items[right, -1:]], axis=1), both, np.bitwise_count(both).sum(1, dtype=np.int64), joins
        joins, at = 0, stop


def descend(items: np.ndarray, words: np.ndarray, count: int, max_k: int | None, first: Iterator | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """(items, supports, joins) of all that grows from the rows, a block of one size at a time. ``first`` are the rows' children, if known."""
    if len(items) < 2 or max_k is not None and items.shape[1] >= max_k:
        return
    for found, rows, supports, joins in children(items, words, count) if first is None else first:
        yield found, supports, joins
        yield from descend(found, rows, count, max_k)


def subtree(bits: np.ndarray, m: int, item: int, count: int, max_k: int | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """(items, supports, joins) of the itemsets whose first item is ``item``, itself included."""
    own = bits[(bits[:, item >> 3] & (128 >> (item & 7))) != 0]
    if len(own) < count:
        return
    yield np.array([[item]], np.int32), np.array([len(own)], np.int64), 0
    if item + 1 >= m or max_k == 1:
        return
    start = (item + 1) >> 3
    flat = np.unpackbits(own[:, start:], axis=1)[:, item + 1 - 8 * start : m - 8 * start]
    supports = flat.sum(0, dtype=np.uint8 if len(own) < 256 else np.int64)  # bytes are added up several at once
    good = np.flatnonzero(supports >= count)
    items, supports = np.stack([np.full(len(good), item), good + item + 1], axis=1).astype(np.int32), supports[good].astype(np.int64)
    yield items, supports, m - 1 - item
    if len(good) > 1 and max_k != 2:
        held = np.ascontiguousarray(flat[:, good].T)
        packed = np.packbits(held, axis=1)
        rows = np.zeros((len(good), -(-packed.shape[1] // 8) * 8), np.uint8)
        rows[:, : packed.shape[1]] = packed
        words = rows.view(np.uint64)
        pairs = keyed_joins(held, words, supports, count) if len(good) >= KEYED else None
        yield from descend(items, words, count, max_k, None if pairs is None else joined_blocks(items, words, pairs))


def tasks(spark: SparkSession, m: int) -> DataFrame:
    """A row for each task; a task takes every so manieth item, since subtrees of first items are larger."""
    parts = max(1, min(m, 16 * spark.sparkContext.defaultParallelism))
    return spark.range(0, parts, 1, parts).withColumn("parts", F.lit(parts))


def firsts(batches, m: int) -> Iterator[int]:
    for batch in batches:
        for at, parts in zip(batch.column("id").to_pylist(), batch.column("parts").to_pylist(), strict=True):
            yield from range(at, m, parts)


def itemsets(spark: SparkSession, bits: np.ndarray, names: list[str], count: int, max_k: int | None, separator: str) -> DataFrame:
    """(k, itemset, support), made while they are read: no level is kept anywhere."""
    shipped, m = spark.sparkContext.broadcast((bits, names)), len(names)

    def run(batches):
        bits, names = shipped.value
        table = pa.array(names, pa.string())
        blocks = (named_batches(items, supports, table, separator) for item in firsts(batches, m) for items, supports, _ in subtree(bits, m, item, count, max_k))
        yield from gathered(chain.from_iterable(blocks))

    return tasks(spark, m).mapInArrow(run, "k int, itemset string, support bigint")


def named_batches(items: np.ndarray, supports: np.ndarray, table: pa.Array, separator: str) -> Iterator[pa.RecordBatch]:
    """Itemsets of one size with their items' names, in blocks."""
    for at in range(0, len(items), BLOCK):
        part = items[at : at + BLOCK]
        text = pc.binary_join_element_wise(*[table.take(pa.array(column)) for column in part.T], separator) if part.shape[1] > 1 else table.take(pa.array(part[:, 0]))
        yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), part.shape[1], np.int32)), text, pa.array(supports[at : at + BLOCK])], ["k", "itemset", "support"])


def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows in batches that are not small, since a subtree has a few of one item and of three."""
    held, rows = [], 0
    for batch in batches:
        held.append(batch)
        rows += len(batch)
        if rows >= BLOCK >> 2:
            yield from pa.Table.from_batches(held).combine_chunks().to_batches()
            held, rows = [], 0
    if held:
        yield from pa.Table.from_batches(held).combine_chunks().to_batches()


def level_sizes(spark: SparkSession, bits: np.ndarray, m: int, count: int, max_k: int | None) -> list[tuple[int, int, int]]:
    """(k, joins, frequent) of the levels. A level without frequent itemsets is the last."""
    shipped = spark.sparkContext.broadcast(bits)

    def run(batches):
        joined, frequent = Counter(), Counter()
        for item in firsts(batches, m):
            for items, _, joins in subtree(shipped.value, m, item, count, max_k):
                joined[items.shape[1]] += joins
                frequent[items.shape[1]] += len(items)
        yield pa.RecordBatch.from_pydict({"k": pa.array(sorted(frequent), pa.int32()), "joined": pa.array([joined[k] for k in sorted(frequent)], pa.int64()), "frequent": pa.array([frequent[k] for k in sorted(frequent)], pa.int64())})

    rows = tasks(spark, m).mapInArrow(run, "k int, joined bigint, frequent bigint").groupBy("k").agg(F.sum("joined"), F.sum("frequent")).orderBy("k").collect()
    return [tuple(r) for r in rows]


def tally(spark: SparkSession, bits: np.ndarray, counts: list[int], max_k: int | None = None) -> dict[tuple[int, int], int]:
    """{(count, k): itemsets} for some counts, without making the itemsets: items of the same transactions are walked as one, and stand for all of their choices."""
    columns, least = np.unpackbits(bits, axis=1), np.array(sorted(counts))  # items that pad the last byte are in no transaction
    rows = np.ascontiguousarray(np.packbits(columns, axis=0).T)
    kept, times = np.unique(rows.view(f"V{rows.shape[1]}").ravel(), return_index=True, return_counts=True)[1:]
    shipped, size = spark.sparkContext.broadcast((np.packbits(columns[:, kept], axis=1), times)), len(kept)

    def run(batches):
        (bits, times), found = shipped.value, Counter()
        plain = bool((times == 1).all())
        for item in firsts(batches, size):
            for items, supports, _ in subtree(bits, size, item, int(least[0]), max_k):
                level = np.searchsorted(least, supports, "right") - 1
                if plain:
                    for at, n in enumerate(np.bincount(level, minlength=len(least)).tolist()):
                        found[at, (1,) * items.shape[1]] += n
                else:
                    rows, n = np.unique(np.column_stack([level, np.sort(times[items], axis=1)]), axis=0, return_counts=True)
                    for row, held in zip(rows.tolist(), n.tolist(), strict=True):
                        found[row[0], tuple(row[1:])] += held
        keys = [key for key in found if found[key]]
        yield pa.RecordBatch.from_pydict({"level": pa.array([k[0] for k in keys], pa.int32()), "times": pa.array([list(k[1]) for k in keys], pa.list_(pa.int64())), "n": pa.array([found[k] for k in keys], pa.int64())})

    out: Counter = Counter()
    for level, held, n in tasks(spark, size).mapInArrow(run, "level int, times array<bigint>, n bigint").groupBy("level", "times").agg(F.sum("n")).collect():
        for k, ways in enumerate(choices(held)):
            if ways and (max_k is None or k <= max_k):
                for count in least[: level + 1].tolist():
                    out[count, k] += n * ways
    return dict(out)


def choices(times: Sequence[int]) -> list[int]:
    """Ways to take one and more of each of some groups, by how many are taken in all."""
    ways = [1]
    for size in times:
        made = [0] * (len(ways) + size)
        for have, w in enumerate(ways):
            for more in range(1, size + 1):
                made[have + more] += w * comb(size, more)
        ways = made
    return ways


class Later(Sequence):
    """A list that is made when it is first looked at."""

    def __init__(self, make: Callable[[], list]):
        self.make, self.held = make, None

    def _list(self) -> list:
        if self.held is None:
            self.held = self.make()
        return self.held

    def __getitem__(self, at):
        return self._list()[at]

    def __len__(self) -> int:
        return len(self._list())
