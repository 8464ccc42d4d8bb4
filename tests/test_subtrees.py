import random

import numpy as np
import pytest

from itemsmith.operators import subtrees
from itemsmith.plans import miners
from itemsmith.streaming import streams
from tests_hand import HAND, database
from test_miners import rows, want


@pytest.fixture
def few_joins(monkeypatch):
    """The driver makes two joins; the executors do the rest."""
    monkeypatch.setattr(subtrees, "DRIVER_JOINS", 2)
    monkeypatch.setattr(subtrees, "BLOCK", 7)


def dense(seed=5, items="ABCDEFGHIJ", n=140):
    """More than a word of transactions for the frequent items; L and M are twins of A."""
    rng = random.Random(seed)
    made = {t: {i for i in items if rng.random() < 0.7} for t in range(n)}
    return {t: "".join(sorted(held | ({"L", "M"} if "A" in held else set()))) for t, held in made.items()}


@pytest.mark.parametrize("run", [miners.mine_prefix_tree, miners.mine_bitmap_itemsets])
def test_subtrees_on_the_executors(spark, few_joins, run):
    for transactions, count in ((HAND, 2), (HAND, 3), (HAND, 7), (dense(), 40)):
        found = run(database(spark, transactions), min_count=count)
        assert (found.bits is not None) == (count != 7)
        assert rows(found) == want(transactions, count)
    assert [(c.k, c.frequent) for c in found.counters] == [(k, sum(len(i.split("|")) == k for i in want(transactions, 40))) for k in range(1, len(found.counters) + 1)]
    assert max(len(i.split("|")) for i in rows(run(database(spark, dense()), min_count=40, max_k=3))) == 3


def test_long_runs_and_blocks(monkeypatch):
    bits = np.packbits(np.random.default_rng(3).random((200, 90)) < 0.3, axis=1)
    found = {}
    for long, block in ((1, 5), (64, 1 << 16), (1000, 40)):
        monkeypatch.setattr(subtrees, "LONG_RUN", long)
        monkeypatch.setattr(subtrees, "BLOCK", block)
        found[long] = sorted((r, s) for i in range(90) for items, supports, _ in subtrees.subtree(bits, 90, i, 12) for r, s in zip(map(tuple, items.tolist()), supports.tolist(), strict=True))
    assert found[1] == found[64] == found[1000] and max(len(r) for r, _ in found[1]) > 2
    held = np.unpackbits(bits, axis=1).astype(bool)
    assert all(held[:, list(r)].all(1).sum() == s for r, s in found[1][::50])


def test_sizes_at_thresholds(spark, monkeypatch):
    db, counts = database(spark, dense()), [40, 60, 75]
    plain = sorted(map(tuple, miners.sizes_above(db, counts).collect()))
    assert plain == sorted((c, k, n) for c in counts for k in range(1, 13) if (n := sum(len(i.split("|")) == k for i in want(dense(), c))))
    monkeypatch.setattr(subtrees, "DRIVER_JOINS", 2)
    assert sorted(map(tuple, miners.sizes_above(db, counts).collect())) == plain
    twins = {t: "ABC" if t % 2 else "C" for t in range(8)}
    assert sorted(map(tuple, miners.sizes_above(database(spark, twins), [4, 8]).collect())) == [(4, 1, 3), (4, 2, 3), (4, 3, 1), (8, 1, 1)]


def test_stream_leaves_large_levels_to_the_executors(spark, few_joins):
    miner = streams.StreamMiner(spark, min_count=2, max_k=None)
    miner.add(spark.sql("select cast('2024-01-01' as timestamp) + make_interval(0, 0, 0, 0, cast(id % 5 as int)) as ts, id % 4 as user_id from range(40)"))
    found = miner.result()
    assert found.bits is not None and found.frame.count() == 15


def test_carried_rows_come_in_pieces(spark, monkeypatch):
    """Of a segment's words, so that a task holds a bounded part of a level; counts and supports stay."""
    from itemsmith.operators import counting, layout

    monkeypatch.setattr(counting, "PIECE_BYTES", 1 << 10)
    transactions = {t: "".join(random.Random(t).sample("ABCDEFGH", 6)) for t in range(700)}
    db = database(spark, transactions)
    ready = miners.prepare(db, min_count=100)
    store = layout.build_bitmap(ready.pairs, ready.m, ready.n, 1024)
    items = np.array([(a, b, c) for a in range(8) for b in range(a + 1, 8) for c in range(b + 1, 8)], np.int32)
    made = counting.advance(spark, store, items)
    sizes = [(r["words"], len(r["payload"]), r["n"]) for r in made.frame.collect()]
    assert len(sizes) > 4 and max(size for _, size, _ in sizes) <= 1 << 10 and sum(n for _, _, n in sizes) == ready.n
    assert counting.count_candidates(spark, made, np.arange(len(items))[:, None], "popcount").tolist() == counting.count_candidates(spark, store, items, "popcount").tolist()
    assert rows(miners.mine_prefix_tree(db, min_count=100, carry="tranlist", segment_bits=1024)) == want(transactions, 100)


def test_large_carried_levels_are_not_stored(spark, monkeypatch):
    """Their rows are made where they are read, from those before: what is kept stays bounded while the itemsets stay whole."""
    from itemsmith.operators import counting, layout

    kept, persist = [], layout.BitmapStore.persist
    monkeypatch.setattr(layout.BitmapStore, "persist", lambda store: kept.append(store.rows * store.n // 8) or persist(store))
    transactions = {t: "".join(random.Random(t).sample("ABCDEFGH", 6)) for t in range(700)}
    db = database(spark, transactions)
    for most, stored in ((0, 1), (40 * 87, 3), (60 * 87, 4)):  # the store alone; pairs, 56 triples that are not kept, some of the sets of four; all
        monkeypatch.setattr(counting, "KEPT_BYTES", most, raising=False)
        kept.clear()
        assert rows(miners.mine_prefix_tree(db, min_count=170, carry="tranlist", segment_bits=256)) == want(transactions, 170)
        assert len(kept) == stored and all(size <= most for size in kept[1:]), (most, kept)


def test_made_rows_are_those_of_the_items(monkeypatch):
    """Through several levels, whole and by blocks, with parents in any order."""
    from itemsmith.operators import kernels

    draw = np.random.default_rng(3)
    matrix = draw.integers(0, 1 << 63, (9, 6), dtype=np.uint64)
    first = draw.integers(0, 9, (40, 2))
    second, third = draw.integers(0, 40, (30, 2)), draw.integers(0, 30, (50, 2))
    level = matrix
    for parents in (first, second, third):
        level = level[parents[:, 0]] & level[parents[:, 1]]
    assert (kernels.made_rows(matrix, [first, second, third], np.arange(50)) == level).all()
    asked = draw.integers(0, 50, (200, 2))
    found = np.bitwise_count(level[asked[:, 0]] & level[asked[:, 1]]).sum(1)
    for block in (1, 64, 1 << 22):
        monkeypatch.setattr(kernels, "BLOCK_WORDS", block)
        assert (kernels.count_made(matrix, [first, second, third], asked, kernels.counter("popcount")) == found).all()
