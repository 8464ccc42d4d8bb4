import time

import numpy as np

from itemsmith.plans import baselines
from test_miners import HAND, database, rows, want


def test_long_transactions_do_not_meet_the_library(spark, monkeypatch):
    import pyspark.ml.fpm

    monkeypatch.setattr(baselines, "LONGEST_PATH", 3)
    monkeypatch.setattr(pyspark.ml.fpm, "FPGrowth", None)
    assert rows(baselines.mine_pattern_growth(database(spark, HAND), min_count=2)) == want(HAND, 2)


def test_pairs_of_long_lists_take_one_pass_a_range():
    rng = np.random.default_rng(4)
    lists = [(tuple(np.flatnonzero(rng.random(2500) < 0.12).tolist()), 1 + i % 2) for i in range(200)]
    start = time.process_time()
    pairs, supports = baselines.path_pairs(lists, 2500, 20, 1 << 21)
    assert time.process_time() - start < 20  # keys sorted anew for each distance took longer
    held, times = np.zeros((200, 2500), np.int64), np.array([t for _, t in lists])
    for row, (ids, _) in zip(held, lists, strict=True):
        row[list(ids)] = 1
    all_pairs = np.triu(held.T @ (held * times[:, None]), 1)
    assert pairs.tolist() == np.argwhere(all_pairs >= 20).tolist() and supports.tolist() == all_pairs[all_pairs >= 20].tolist()
    few = [(tuple(sorted(rng.choice(2500, 3, replace=False).tolist())), 2) for _ in range(50)]
    assert sum(baselines.path_pairs(few, 2500, 2)[1]) >= 300
