import numpy as np

from itemsmith.operators.prefix_tree import PrefixTree
from itemsmith.plans.baselines import TransactionTrie, Walk


def tree():
    t = PrefixTree.from_items(4)  # A B C D
    t.grow(np.array([[0, 1], [0, 2], [0, 3], [1, 2]], np.int32))
    return t


def test_joins_and_path_test():
    batch = tree().candidates()
    assert batch.joined == 3 and batch.items.tolist() == [[0, 1, 2]]  # ABD lacks BD, ACD lacks CD
    assert len(tree().candidates(prune=False).items) == 3
    assert tree().contains([1, 2]) and not tree().contains([2, 3]) and not tree().contains([0, 1, 2])


def test_settle_removes_parents():
    batch = tree().candidates(prune=False)
    assert batch.settle(np.array([5, 1, 5]), 2).tolist() == [0, 2]
    assert batch.left.tolist()[1] == -1 == batch.right.tolist()[1]


def test_walks_count_like_sets():
    rng = np.random.default_rng(4)
    lists = [np.flatnonzero(rng.random(8) < 0.5) for _ in range(60)]
    items = np.array(sorted({tuple(sorted(rng.choice(8, 3, replace=False))) for _ in range(30)}), np.int32)
    want = [sum(set(i) <= set(x.tolist()) for x in lists) for i in items.tolist()]
    assert Walk(items).count(lists, 8).tolist() == want
    merged = {}
    for x in lists:
        merged[tuple(x.tolist())] = merged.get(tuple(x.tolist()), 0) + 1
    assert TransactionTrie(list(merged.items())).count(items).tolist() == want
