import random
from itertools import combinations

import numpy as np
import pytest

from itemsmith.functions.builders import escape_items
from itemsmith.functions.session import dense_ids
from itemsmith.operators import candidates, counting, layout
from itemsmith.plans import baselines, miners, planner
from itemsmith.sources.transactions import clean
from itemsmith.streaming.streams import StreamMiner

HAND = {1: "ABC", 2: "ABCD", 3: "ACD", 4: "BC", 5: "ABD", 6: "CE"}
RUNS = {
    "tree": miners.mine_prefix_tree,
    "table16": lambda db, **o: miners.mine_prefix_tree(db, counter="table16", segment_bits=128, **o),
    "tranlist": lambda db, **o: miners.mine_prefix_tree(db, carry="tranlist", **o),
    "vertical": lambda db, **o: miners.mine_prefix_tree(db, pair_strategy="vertical", encoding="auto", **o),
    "codegen": lambda db, **o: miners.mine_prefix_tree(db, counter="codegen", **o),
    "sql_bitmap": lambda db, **o: miners.mine_prefix_tree(db, counter="sql_bitmap", **o),
    "bitmap": miners.mine_bitmap_itemsets,
    "bitmap_tables": lambda db, **o: miners.mine_bitmap_itemsets(db, join="bitmap", **o),
    "bitmap_search": lambda db, **o: miners.mine_bitmap_itemsets(db, join="sorted_run", prune="binary_search", pair_strategy="vertical", **o),
    "scan": baselines.mine_horizontal_scan,
    "scan_join": lambda db, **o: baselines.mine_horizontal_scan(db, relational=True, **o),
    "trie": baselines.mine_transaction_trie,
    "mllib": baselines.mine_pattern_growth,
    "grouped": lambda db, **o: baselines.mine_pattern_growth(db, impl="grouped", **o),
}


def database(spark, transactions):
    return clean(spark.createDataFrame([(t, i) for t, items in transactions.items() for i in items], "tid bigint, item string"))


def want(transactions, count):
    found = {}
    for items in transactions.values():
        for k in range(1, len(items) + 1):
            for c in combinations(sorted(set(items)), k):
                found[c] = found.get(c, 0) + 1
    return {("|".join(c)): n for c, n in found.items() if n >= count}


def rows(result):
    return {r["itemset"]: r["support"] for r in result.frame.collect()}


@pytest.mark.parametrize("name", RUNS)
def test_hand_database(spark, name):
    db = database(spark, HAND)
    for count, size in ((3, 8), (2, 13), (1, 17)):
        found = rows(RUNS[name](db, min_count=count))
        assert found == want(HAND, count)
        assert len(found) == size
    assert rows(RUNS[name](db, min_count=7)) == {}


def test_items_that_hold_the_separator(spark):
    db = database(spark, {1: ["a|b", "c%"], 2: ["a|b", "c%"]})
    with pytest.raises(ValueError, match="escape_items"):
        miners.mine_prefix_tree(db, min_count=1)
    assert rows(miners.mine_prefix_tree(escape_items(db), min_count=1)) == {"a%7Cb": 2, "c%25": 2, "a%7Cb|c%25": 2}


def test_carried_rows_are_dropped_when_levels_shrink(spark):
    """Levels that pass the bound for carrying rows on and fall below it again."""
    rng = random.Random(7)
    data = {t: sorted(rng.sample([f"i{i:02}" for i in range(16)], 13)) for t in range(3)}
    data |= {t: sorted(rng.sample([f"i{i:02}" for i in range(16)], 5)) for t in range(3, 40)}
    expected = want(data, 1)
    found = miners.mine_prefix_tree(database(spark, data), min_count=1)
    assert max(c.frequent for c in found.counters) < 4096 or rows(found) == expected
    assert max(c.frequent for c in found.counters) > 4096 > found.counters[-2].frequent


def test_large_levels_become_tables(spark, monkeypatch):
    """Small bounds: levels turn into tables after the second one, candidates leave in several parts, and no row of a level passes the driver by an iterator."""
    rng = random.Random(3)
    data = {t: sorted({f"i{rng.randrange(12)}" for _ in range(rng.randrange(3, 10))}) for t in range(200)}
    monkeypatch.setattr(miners, "LOCAL_BYTES", 64 * 16)
    monkeypatch.setattr(counting, "SHIP_BYTES", 256)
    monkeypatch.setattr(counting, "COUNT_BLOCK", 8)
    monkeypatch.setattr(type(spark.range(1)), "toLocalIterator", None)
    for prune in ("auto", "binary_search", "none"):
        found = miners.mine_bitmap_itemsets(database(spark, data), min_count=6, prune=prune)
        assert rows(found) == want(data, 6) and found.sent["broadcast_bytes"] > 256
    assert rows(miners.mine_bitmap_itemsets(database(spark, data), min_count=6, join="sorted_run")) == want(data, 6)


def test_bitmaps_sort_and_search_as_itemsets():
    rng = np.random.default_rng(5)
    level = np.unique(np.sort(np.array([rng.choice(130, 4, replace=False) for _ in range(500)]), axis=1), axis=0)
    keys = candidates.as_keys(candidates.bit_rows(level, 130))
    assert (np.argsort(keys) == np.arange(len(level))).all()
    known = set(map(tuple, level.tolist()))
    made, joined = candidates.LocalLevel(level, 130).candidates()
    plain = [(*a, b[-1]) for i, a in enumerate(level.tolist()) for b in level.tolist()[i + 1 :] if a[:-1] == b[:-1]]
    assert joined == len(plain) and [tuple(c) for c in made.tolist()] == [c for c in plain if all(c[:d] + c[d + 1 :] in known for d in range(5))]


def test_scans_of_pairs_in_ranges(spark):
    rng = random.Random(8)
    data = {t: sorted(rng.sample(range(40), rng.randrange(1, 12))) for t in range(300)}
    lists = spark.createDataFrame(list(data.items()), "tid bigint, ids array<int>")
    totals = {}
    for ids in data.values():
        for p in combinations(ids, 2):
            totals[p] = totals.get(p, 0) + 1
    pairs, supports = baselines.scan_pairs(lists, 40, 5, most=64)
    assert dict(zip(map(tuple, pairs.tolist()), supports.tolist())) == {p: n for p, n in totals.items() if n >= 5}


def test_segments_bound_the_rows_of_a_task():
    assert layout.segment_bits_for(64, 10**9) == 1 << 20
    assert layout.segment_bits_for(64, 10**9, 30 * 10**9) * 30 <= layout.SEGMENT_PAIRS
    assert layout.segment_bits_for(10**6, 10**9, 10**10) * 10**6 <= layout.MATRIX_BITS and layout.segment_bits_for(10**9, 10**9) == 128


def test_level_counters(spark):
    counters = miners.mine_prefix_tree(database(spark, HAND), min_count=3).counters
    assert [(c.k, c.joined, c.candidates, c.frequent) for c in counters] == [(1, 4, 4, 4), (2, 6, 6, 4), (3, 3, 1, 0)]
    counters = miners.mine_bitmap_itemsets(database(spark, HAND), min_count=2).counters
    assert [(c.k, c.joined, c.candidates, c.frequent) for c in counters] == [(1, 4, 4, 4), (2, 6, 6, 6), (3, 4, 4, 3), (4, 1, 0, 0)]


@pytest.mark.parametrize("n", [1, 127, 128, 129])
def test_padding(spark, n):
    data = {t: "AB" if t % 2 else "A" for t in range(n)}
    assert rows(miners.mine_prefix_tree(database(spark, data), min_count=1, pair_strategy="vertical")) == want(data, 1)


def test_equal_transactions_and_nulls(spark):
    data = {t: "ABCDE" for t in range(9)}
    assert len(rows(miners.mine_prefix_tree(database(spark, data), "1.0"))) == 31
    db = clean(spark.createDataFrame([(1, "A"), (1, "A"), (1, None), (2, "A")], "tid bigint, item string"))
    assert rows(miners.mine_prefix_tree(db, min_count=1)) == {"A": 2}
    with pytest.raises(Exception, match="without a tid"):
        clean(spark.createDataFrame([(None, "A")], "tid bigint, item string")).collect()


def test_empty_database(spark):
    empty = spark.createDataFrame([], "tid bigint, item string")
    for name in ("tree", "bitmap", "scan", "trie", "mllib", "grouped"):
        assert rows(RUNS[name](empty, min_count=1)) == {}


@pytest.mark.parametrize("seed", [0, 1])
def test_random_databases(spark, seed):
    rng = random.Random(seed)
    data = {t: [f"i{rng.randrange(9)}" for _ in range(rng.randrange(1, 8))] for t in range(90)}
    data = {t: sorted(set(x)) for t, x in data.items()}
    for name in ("table16", "tranlist", "bitmap", "bitmap_tables", "scan", "trie", "grouped"):
        assert rows(RUNS[name](database(spark, data), min_count=4)) == want(data, 4)


def test_limits(spark):
    db = database(spark, HAND)
    with pytest.raises(ValueError, match="max_candidates"):
        miners.mine_prefix_tree(db, min_count=2, max_candidates=1)
    assert max(len(k.split("|")) for k in rows(miners.mine_prefix_tree(db, min_count=1, max_k=2))) == 2


def test_store_round_trip(spark, tmp_path):
    ready = miners.prepare(database(spark, HAND), min_count=1)
    store = layout.build_bitmap(ready.pairs, ready.m, ready.n)
    store.save(str(tmp_path / "store"))
    again = layout.BitmapStore.load(spark, str(tmp_path / "store"), store.rows, store.n)
    assert {r["item_id"]: r["ones"] for r in again.ones().collect()} == dict(enumerate(ready.supports.tolist()))


def test_dense_ids(spark):
    ids = dense_ids(spark.createDataFrame([(f"x{i:03}",) for i in range(200)], "item string"), "item", "id").orderBy("item").collect()
    assert [r["id"] for r in ids] == list(range(200))


def test_planner():
    assert planner.pair_strategy(planner.Stats(14_743, 2_000, 59_945, 119_239)) == "horizontal"
    assert planner.pair_strategy(planner.Stats(1_500, 64, 43_176, 600_000)) == "vertical"
    assert planner.choose_plan(planner.Stats(1_500, 64, 43_176, 600_000)).miner == "bitmap"
    assert planner.choose_plan(planner.Stats(14_743, 2_000, 59_945, 119_239)).miner == "tree"


def test_additive_batches(spark):
    events = spark.createDataFrame([(h * 3600 + u, u) for h in range(20) for u in range(6) if (h * u) % 4 < 3], "s bigint, user_id bigint")
    events = events.selectExpr("timestamp_seconds(s) as ts", "user_id")
    miner = StreamMiner(spark, min_count=5, max_k=None)
    for low, high in ((0, 7), (7, 14), (14, 20)):
        miner.add(events.where(f"unix_timestamp(ts) >= {low * 3600} and unix_timestamp(ts) < {high * 3600}"))
    whole = StreamMiner(spark, min_count=5, max_k=None)
    whole.add(events)
    assert rows(miner.result()) == rows(whole.result())
