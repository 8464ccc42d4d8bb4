"""Pairs and levels of few transactions and many items, which are counted on the executors without a shuffle of pairs."""

import pytest

from itemsmith.operators import counting, subtrees
from itemsmith.plans import baselines, miners
from test_miners import database, rows, want
from test_subtrees import dense


def test_pairs_are_not_sent(spark, monkeypatch):
    ready = miners.prepare(database(spark, dense(n=300)), min_count=40)
    sent = sorted(map(tuple, miners.named_pairs(ready).select("itemset", "support").collect()))
    monkeypatch.setattr(miners, "SENT_PAIRS", 0)
    monkeypatch.setattr(counting, "pair_supports", None)
    assert sent and sorted(map(tuple, miners.named_pairs(ready).select("itemset", "support").collect())) == sent


@pytest.mark.parametrize("run", [baselines.mine_horizontal_scan, baselines.mine_transaction_trie, lambda db, **o: miners.mine_prefix_tree(db, counter="codegen", **o)])
def test_baselines_leave_large_levels_to_the_executors(spark, monkeypatch, run):
    monkeypatch.setattr(subtrees, "DRIVER_JOINS", 2)
    found = run(database(spark, dense()), min_count=40)
    assert found.bits is not None and rows(found) == want(dense(), 40)


def test_pairs_of_a_range_alone_are_made():
    import numpy as np

    flat, ends = np.array([0, 1, 2, 1, 2, 3]), np.array([0, 3, 6])
    pairs = [(a, b, o) for left, right, owner in baselines.list_pairs(flat, ends, 1, 2) for a, b, o in zip(left.tolist(), right.tolist(), owner.tolist(), strict=True)]
    assert sorted(pairs) == [(1, 2, 0), (1, 2, 1), (1, 3, 1)]
