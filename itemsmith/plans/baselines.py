"""Baselines: horizontal scan, transaction trie, pattern growth and brute force.

All return the rows of the bitmap miners. The serial scan runs in one task on
purpose, as the system that it stands for does; it is for comparison on data of a
size that one task can hold.
"""

from __future__ import annotations

from dataclasses import replace
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.session import bounded
from ..operators import counting, kernels, subtrees
from .miners import Prepared, mine_prefix_tree, prepare
from .result import RESULT, SEPARATOR, MiningResult, Timings, named

#: Items of a transaction that the library's growth takes: it sends its trees node inside node, and deep ones overflow the stack (800 items did).
LONGEST_PATH = 256
#: Pairs inside transactions from which the growth is our own, on transactions that are broadcast as bits if they fit.
GROWN_PAIRS = 1 << 26
#: Items of the transactions of one trie, about.
TRIE_ITEMS = 1 << 19
#: Keys of pairs that are sorted at once.
PAIR_KEYS = 1 << 22
#: Frontier entries (transaction, node) that a scan expands at once.
FRONTIER = 1 << 20


class Walk:
    """Candidates of one size as a tree in arrays: children of node j of depth d are ``first[d][j] : first[d][j + 1]`` of depth d + 1."""

    def __init__(self, items: np.ndarray):
        self.first, self.item = [], []
        parent = np.zeros(len(items), np.int64)
        for d in range(items.shape[1]):
            head = np.ones(len(items), bool)
            head[1:] = (parent[1:] != parent[:-1]) | (items[1:, d] != items[:-1, d])
            self.item.append(items[head, d])
            self.first.append(np.searchsorted(parent[head], np.arange((parent[-1] if len(parent) else -1) + 2)))
            parent = np.cumsum(head) - 1

    def count(self, lists: list[np.ndarray], width: int) -> np.ndarray:
        """Candidates contained in the lists: all matching paths are followed at once, one is added at each leaf."""
        total = np.zeros(len(self.item[-1]), np.int64)
        at = 0
        while at < len(lists):
            part = lists[at : at + max(1, FRONTIER * 8 // width)]
            at += len(part)
            held = np.zeros((len(part), width), bool)
            for row, ids in zip(held, part, strict=True):
                row[ids] = True
            self._expand(held, np.arange(len(part)), np.zeros(len(part), np.int64), 0, total)
        return total

    def _expand(self, held: np.ndarray, who: np.ndarray, node: np.ndarray, depth: int, total: np.ndarray) -> None:
        fan = self.first[depth][node + 1] - self.first[depth][node]
        ends = np.cumsum(fan)
        cuts = [0, *(np.searchsorted(ends, np.arange(FRONTIER, ends[-1], FRONTIER)) + 1 if len(ends) else []), len(who)]
        for s, e in zip(cuts[:-1], cuts[1:], strict=True):
            if s >= e:
                continue
            more = fan[s:e]
            child = np.repeat(self.first[depth][node[s:e]] - (np.cumsum(more) - more), more) + np.arange(more.sum())
            owner = np.repeat(who[s:e], more)
            match = held[owner, self.item[depth][child]]
            if depth == len(self.item) - 1:
                total += np.bincount(child[match], minlength=len(total))
            elif match.any():
                self._expand(held, owner[match], child[match], depth + 1, total)


def scan_count(spark: SparkSession, lists: DataFrame, candidates: np.ndarray, width: int) -> np.ndarray:
    """Supports by a scan of all (tid, ids) lists; a task adds up its own matches."""
    shipped, size = spark.sparkContext.broadcast(Walk(candidates)), len(candidates)

    def run(batches):
        total = np.zeros(size, np.int64)
        for batch in batches:
            column = batch.column("ids")
            flat, ends = column.flatten().to_numpy(), column.offsets.to_numpy() - column.offsets[0].as_py()
            total += shipped.value.count([flat[s:e] for s, e in zip(ends[:-1], ends[1:], strict=True)], width)
        yield from counting.emit(total)

    return counting.summed(lists.select("ids").mapInArrow(run, "block int, counts binary"), size)


def list_pairs(flat: np.ndarray, ends: np.ndarray, start: int = 0, stop: int | None = None):
    """(left, right, list) of the pairs of items of lists that lie one after the other, left ones in a range, by their distance in the list."""
    owner = np.repeat(np.arange(len(ends) - 1), np.diff(ends))
    last, at, step = np.repeat(ends[1:], np.diff(ends)), np.arange(len(flat)) if stop is None else np.flatnonzero((flat >= start) & (flat < stop)), 1
    while len(at := at[at + step < last[at]]):
        yield flat[at], flat[at + step], owner[at]
        step += 1


def scan_pairs(lists: DataFrame, m: int, count: int, most: int = counting.PAIR_BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """(pairs, supports) of the frequent ones: each scan counts the pairs of a range of first items in a triangular array, so that any number of items will do."""
    found = [(np.empty((0, 2), np.int32), np.empty(0, np.int64))]
    for start, stop in kernels.pair_ranges(m, most):
        starts = np.concatenate([[0], np.cumsum(m - 1 - np.arange(start, stop))])

        def run(batches, start=start, stop=stop, starts=starts):
            total = np.zeros(starts[-1], np.int64)
            for batch in batches:
                column = batch.column("ids")
                flat, ends = column.flatten().to_numpy(), column.offsets.to_numpy() - column.offsets[0].as_py()
                for left, right, _ in list_pairs(flat, ends, start, stop):
                    np.add.at(total, starts[left - start] + right - left - 1, 1)
            at = np.flatnonzero(total)
            if len(at):
                yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["at", "n"])

        kept = lists.select("ids").mapInArrow(run, "at bigint, n bigint").groupBy("at").agg(F.sum("n").alias("n")).where(F.col("n") >= count).orderBy("at").toPandas()
        at = kept["at"].to_numpy(np.int64)
        found.append((kernels.pair_ids(at, m, start), kept["n"].to_numpy(np.int64)))
    return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])


def mine_horizontal_scan(db: DataFrame, min_support=None, min_count: int | None = None, partitions: int | None = None, relational: bool = False, **options) -> MiningResult:
    """Every level scans all transactions. ``partitions=1`` is the serial form; ``relational`` joins candidates to transactions instead of walking a tree."""
    ready = options.pop("ready", None) or prepare(db, min_support, min_count, options.pop("n_transactions", None))
    if partitions:
        ready = replace(ready, lists=ready.lists.coalesce(partitions).persist())  # the caller's stay as they are
        ready.lists.count()
    return mine_prefix_tree(db, counter="join" if relational else "scan", ready=ready, **options)


class TransactionTrie:
    """Merged transactions in pre-order arrays; an item's nodes are found by its list, and descendants by ranges of numbers."""

    def __init__(self, lists: list[tuple[tuple[int, ...], int]]):
        lists = sorted(lists)
        item, end, weight, stack, last = [], [], [], [], ()
        for ids, times in lists:
            shared = 0
            while shared < min(len(ids), len(last)) and ids[shared] == last[shared]:
                shared += 1
            for node in stack[shared:]:
                end[node] = len(item)
            del stack[shared:]
            for i in ids[shared:]:
                stack.append(len(item))
                item.append(i)
                end.append(0)
                weight.append(0)
            for node in stack:
                weight[node] += times
            last = ids
        for node in stack:
            end[node] = len(item)
        self._index(np.array(item, np.int64), np.array(end, np.int64), np.array(weight, np.int64))

    @classmethod
    def of(cls, item: np.ndarray, end: np.ndarray, weight: np.ndarray) -> TransactionTrie:
        """The trie of such arrays."""
        trie = cls.__new__(cls)
        trie._index(item, end, weight)
        return trie

    def _index(self, item: np.ndarray, end: np.ndarray, weight: np.ndarray) -> None:
        self.item, self.end, self.weight = item, end, weight
        order = np.argsort(item, kind="stable")
        self.nodes = dict(zip(*(lambda v, s: (v.tolist(), np.split(order, s[1:])))(*np.unique(item[order], return_index=True)), strict=True)) if len(item) else {}

    def below(self, nodes: np.ndarray | None, item: int) -> np.ndarray:
        """Nodes of the item among the descendants of ``nodes``, which are no descendants of each other."""
        own = self.nodes.get(item, np.empty(0, np.int64))
        if nodes is None or not len(own) or not len(nodes):
            return own if nodes is None else own[:0]
        at = np.searchsorted(nodes, own, "right") - 1
        return own[(at >= 0) & (own < self.end[nodes[np.maximum(at, 0)]])]

    def count(self, candidates: np.ndarray) -> np.ndarray:
        """Supports, descending the candidates' tree and the trie together."""
        out, stack, last = np.zeros(len(candidates), np.int64), [], ()
        for n, row in enumerate(candidates.tolist()):
            shared = 0
            while shared < min(len(row), len(last)) and row[shared] == last[shared]:
                shared += 1
            del stack[shared:]
            for i in row[shared:]:
                stack.append(self.below(stack[-1] if stack else None, i))
            out[n] = self.weight[stack[-1]].sum()
            last = row
        return out


def path_pairs(lists: list[tuple[tuple[int, ...], int]], m: int, count: int, most: int = counting.PAIR_BLOCK) -> tuple[np.ndarray, np.ndarray]:
    """(pairs in order, supports) of the frequent ones among merged transactions (items, times): added up by sorted keys if the lists make few pairs, else in arrays of all pairs of a range of first items."""
    flat = np.array([i for ids, _ in lists for i in ids], np.int64)
    ends, times = np.cumsum([0, *(len(ids) for ids, _ in lists)]), np.array([t for _, t in lists], np.int64)
    sizes = np.diff(ends)
    if int((sizes * (sizes - 1) // 2).sum()) * 8 < m * (m - 1) // 2:
        keys, sums = np.empty(0, np.int64), np.empty(0, np.int64)
        for left, right, owner in list_pairs(flat, ends):
            for at in range(0, len(left), PAIR_KEYS):
                own = slice(at, at + PAIR_KEYS)
                keys, where = np.unique(np.append(keys, left[own] * m + right[own]), return_inverse=True)
                sums = np.bincount(where, np.append(sums, times[owner[own]]), len(keys)).astype(np.int64)
        keys, sums = keys[sums >= count], sums[sums >= count]
        return np.stack([keys // m, keys % m], axis=1).astype(np.int32), sums
    found = [(np.empty((0, 2), np.int32), np.empty(0, np.int64))]
    for start, stop in kernels.pair_ranges(m, most):
        starts = np.concatenate([[0], np.cumsum(m - 1 - np.arange(start, stop))])
        total = np.zeros(starts[-1], np.int64)
        for left, right, owner in list_pairs(flat, ends, start, stop):
            np.add.at(total, starts[left - start] + right - left - 1, times[owner])
        at = np.flatnonzero(total >= count)
        found.append((kernels.pair_ids(at, m, start), total[at]))
    return np.concatenate([f[0] for f in found]), np.concatenate([f[1] for f in found])


def mine_transaction_trie(db: DataFrame, min_support=None, min_count: int | None = None, max_k: int | None = None, ready: Prepared | None = None, walk: bool = True) -> MiningResult:
    """Candidates in a trie, transactions in tries of a bounded size, counted together; supports add up over tries. Equal transactions are merged before, in Spark."""
    return mine_prefix_tree(db, min_support, min_count, counter="trie", max_k=max_k, max_candidates=None, ready=ready, walk=walk)


def trie_rows(batches):
    """Merged transactions (ids, times) as tries in arrays, each of about TRIE_ITEMS items."""

    def packed(lists):
        trie = TransactionTrie(lists)
        return pa.RecordBatch.from_pydict({name: pa.array([getattr(trie, name).tobytes()], pa.binary()) for name in ("item", "end", "weight")})

    held, size = [], 0
    for batch in batches:
        for ids, times in zip(batch.column("ids"), batch.column("times").to_pylist(), strict=True):
            held.append((tuple(ids.values.to_numpy().tolist()), times))
            size += len(held[-1][0])
            if size >= TRIE_ITEMS:
                yield packed(held)
                held, size = [], 0
    if held:
        yield packed(held)


def trie_pairs(merged: DataFrame, m: int, count: int) -> tuple[np.ndarray, np.ndarray]:
    """(pairs in order, supports) of the frequent ones; each task adds up the pairs on its paths."""

    def run(batches):
        lists = [(tuple(ids.values.to_numpy().tolist()), times) for batch in batches for ids, times in zip(batch.column("ids"), batch.column("times").to_pylist(), strict=True)]
        pairs, sums = path_pairs(lists, m, 1)
        if len(pairs):
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 0].astype(np.int64) * m + pairs[:, 1]), pa.array(sums)], ["at", "n"])

    found = merged.mapInArrow(run, "at bigint, n bigint").groupBy("at").agg(F.sum("n").alias("n")).where(F.col("n") >= count).orderBy("at").toPandas()
    at = found["at"].to_numpy(np.int64)
    return np.stack([at // m, at % m], axis=1).astype(np.int32), found["n"].to_numpy(np.int64)


def trie_count(spark: SparkSession, tries: DataFrame, candidates: np.ndarray) -> np.ndarray:
    """Supports of the candidates in all tries; a task adds up its own."""
    shipped, size = spark.sparkContext.broadcast(candidates), len(candidates)

    def run(batches):
        total = np.zeros(size, np.int64)
        for batch in batches:
            for row in batch.to_pylist():
                total += TransactionTrie.of(*(np.frombuffer(row[name], np.int64) for name in ("item", "end", "weight"))).count(shipped.value)
        yield from counting.emit(total)

    return counting.summed(tries.mapInArrow(run, "block int, counts binary"), size)


def mine_pattern_growth(db: DataFrame, min_support=None, min_count: int | None = None, impl: str = "mllib", groups: int | None = None, ready: Prepared | None = None) -> MiningResult:
    """Pattern growth without candidates: the library's, or ``grouped``, our own, which also grows transactions over LONGEST_PATH.

    Transactions with many pairs that are small as bits are grown from a broadcast of all, without sending conditional transactions.
    """
    ready, times = ready or prepare(db, min_support, min_count), Timings()
    with times.spent("total"), times.spent("counting"):
        if not ready.m:
            return MiningResult(db.sparkSession.createDataFrame([], RESULT), [], times, ready.n, ready.count)
        if ready.stats.pair_rows > GROWN_PAIRS and subtrees.fits(ready.n, ready.m):
            frame = whole_growth(ready)
            return MiningResult(frame, [], times, ready.n, ready.count)
        size, longest = ready.lists.agg(F.count("*"), F.max(F.size("ids"))).first() if impl == "mllib" else (0, 0)
        if impl == "mllib" and longest <= LONGEST_PATH:
            from pyspark.ml.fpm import FPGrowth

            # The library rounds minSupport * rows up; half a transaction less always gives the exact count.
            model = FPGrowth(itemsCol="ids", minSupport=max(0.0, (ready.count - 0.5) / size)).fit(ready.lists.select("ids"))
            levels = model.freqItemsets.select(F.array_sort("items").alias("items"), F.col("freq").alias("support"))
        else:
            levels = grouped_growth(ready, groups or 4 * db.sparkSession.sparkContext.defaultParallelism)
        frame = named(levels, ready.dictionary, ready.names).persist()
        frame.count()
    return MiningResult(frame, [], times, ready.n, ready.count)


def grouped_growth(ready: Prepared, groups: int) -> DataFrame:
    """(items, support): items are dealt to groups by their rank in falling support; each group gets the prefixes that end in its items and grows alone."""
    order = np.argsort(-ready.supports, kind="stable")
    ranks = ready.pairs.sparkSession.createDataFrame(pa.table({"item_id": pa.array(order, pa.int32()), "rank": pa.array(np.arange(ready.m), pa.int32())}))
    ranked = ready.pairs.join(bounded(ranks, ready.m, 8), "item_id").groupBy("tid").agg(F.array_sort(F.collect_list("rank")).alias("path")).select("path")
    last = F.transform("path", lambda r, i: F.struct((r % groups).alias("group"), i.alias("at")))
    # The longest prefix for each group: up to the last of its items.
    cuts = F.map_from_entries(F.transform(F.array_distinct(F.transform("path", lambda r: r % groups)), lambda g: F.struct(g, F.array_max(F.transform(F.filter(last, lambda s: s["group"] == g), lambda s: s["at"])))))
    prefixes = ranked.select("path", F.explode(cuts).alias("group", "at")).select("group", F.slice("path", F.lit(1), F.col("at") + 1).alias("path"))
    merged = prefixes.groupBy("group", "path").agg(F.count("*").alias("times"))  # equal prefixes travel once
    count, names = ready.count, order.tolist()

    def grow(key: tuple[pa.Scalar, ...], table: pa.Table) -> pa.Table:
        group, found = key[0].as_py(), []
        paths = list(zip(table.column("path").to_pylist(), table.column("times").to_pylist(), strict=True))
        for suffix, support in local_growth(paths, count, lambda r: r % groups == group):
            found.append((sorted(names[r] for r in suffix), support))
        return pa.table({"items": pa.array([f[0] for f in found], pa.list_(pa.int32())), "support": pa.array([f[1] for f in found], pa.int64())})

    return merged.groupBy("group").applyInArrow(grow, "items array<int>, support bigint")


def local_growth(paths: list[tuple[list[int], int]], count: int, own=None, suffix: tuple[int, ...] = ()):
    """Frequent sets whose deepest item is ``own``, by recursion on conditional paths (prefix, times)."""
    totals: dict[int, int] = {}
    for path, times in paths:
        for r in path:
            totals[r] = totals.get(r, 0) + times
    for r, total in totals.items():
        if total < count or own and not own(r):
            continue
        found = (r, *suffix)
        yield found, total
        below: dict[tuple[int, ...], int] = {}
        for path, times in paths:
            if r in path:
                prefix = tuple(path[: path.index(r)])
                if prefix:
                    below[prefix] = below.get(prefix, 0) + times
        if below:
            yield from local_growth([(list(p), t) for p, t in below.items()], count, None, found)


def whole_growth(ready: Prepared) -> DataFrame:
    """The result from all transactions as broadcast bits, items in falling support: each task grows the sets whose deepest items are its own, made while they are read."""
    spark, m, count, order = ready.lists.sparkSession, ready.m, ready.count, np.argsort(-ready.supports, kind="stable").astype(np.int32)
    rows, times = np.unique(ranked_bits(subtrees.transaction_bits(ready.lists, m), order, m), axis=0, return_counts=True)  # equal transactions are sent once
    shipped = spark.sparkContext.broadcast((rows, times, order, ready.names))

    def run(batches):
        bits, times, order, names = shipped.value
        table = pa.array(names, pa.string())
        for rank in subtrees.firsts(batches, m):
            for sets, supports in gathered(grow_rank(bits, times, rank, count)):
                yield from subtrees.named_batches(np.sort(order[sets], axis=1), supports, table, SEPARATOR)

    return subtrees.tasks(spark, m).mapInArrow(run, RESULT)


def gathered(blocks):
    """Blocks of one size put together, since most are of a few sets."""
    held, size = {}, 0
    for sets, supports in blocks:
        held.setdefault(sets.shape[1], []).append((sets, supports))
        size += len(sets)
        if size >= subtrees.BLOCK:
            yield from (tuple(np.concatenate(part) for part in zip(*parts, strict=True)) for parts in held.values())
            held, size = {}, 0
    yield from (tuple(np.concatenate(part) for part in zip(*parts, strict=True)) for parts in held.values())


def ranked_bits(bits: np.ndarray, order: np.ndarray, m: int) -> np.ndarray:
    """Transactions as bits over ranks instead of items, some at a time."""
    step = max(1, (1 << 25) // max(1, m))
    return np.concatenate([np.packbits(np.unpackbits(bits[at : at + step], axis=1)[:, order], axis=1) for at in range(0, len(bits), step)])


def grow_rank(bits: np.ndarray, times: np.ndarray, rank: int, count: int):
    """(sets of ranks, supports) of the sets whose deepest rank is this one, in blocks."""
    held = (bits[:, rank >> 3] & (128 >> (rank & 7))) != 0
    total = int(times[held].sum())
    if total < count:
        return
    yield np.array([[rank]]), np.array([total])
    if rank:
        yield from grow_paths(np.unpackbits(bits[held, : (rank + 7) >> 3], axis=1)[:, :rank], times[held], np.arange(rank), np.array([rank]), count)


def grow_paths(paths: np.ndarray, times: np.ndarray, ranks: np.ndarray, suffix: np.ndarray, count: int):
    """(sets, supports) that the suffix grows to on its conditional paths: a row for each, a column for each rank. Equal paths are merged where few ranks are left."""
    supports = paths.sum(0, dtype=np.uint8 if len(paths) < 256 else np.int64) if (times == 1).all() else weighted(paths, times)
    good = np.flatnonzero(supports >= count)
    if not len(good):
        return
    ranks, supports = ranks[good], supports[good].astype(np.int64)
    yield np.column_stack([ranks, np.tile(suffix, (len(good), 1))]), supports
    if len(good) < 2:
        return
    paths = paths[:, good]
    if len(good) < 20 and 1 << len(good) < len(paths):
        keys = paths @ (1 << np.arange(len(good)))
        sums = np.bincount(keys, times, 1 << len(good)).astype(np.int64)
        keys = np.flatnonzero(sums)
        paths, times = (keys[:, None] >> np.arange(len(good)) & 1).astype(np.uint8), sums[keys]
    for at in range(1, len(good)):
        held = np.flatnonzero(paths[:, at])
        yield from grow_paths(paths[held, :at], times[held], ranks[:at], np.append(ranks[at], suffix), count)


def weighted(paths: np.ndarray, times: np.ndarray) -> np.ndarray:
    """Sum of each column, a row counted as often as it occurs, some rows at a time."""
    total, step = np.zeros(paths.shape[1]), max(1, (1 << 22) // paths.shape[1])
    for at in range(0, len(paths), step):
        total += times[at : at + step].astype(np.float64) @ paths[at : at + step].astype(np.float64)
    return total.astype(np.int64)


def brute_force(db: DataFrame, min_support=None, min_count: int | None = None, max_k: int = 3) -> DataFrame:
    """All subsets of each transaction up to ``max_k`` items, counted. For tests."""
    ready = prepare(db, min_support, min_count)

    def run(batches):
        for batch in batches:
            sets = [list(c) for ids in batch.column("ids").to_pylist() for k in range(1, max_k + 1) for c in combinations(ids, k)]
            yield pa.RecordBatch.from_arrays([pa.array(sets, pa.list_(pa.int32()))], ["items"])

    counted = ready.lists.select("ids").mapInArrow(run, "items array<int>").groupBy("items").agg(F.count("*").alias("support")).where(F.col("support") >= ready.count)
    return named(counted, ready.dictionary, ready.names)
