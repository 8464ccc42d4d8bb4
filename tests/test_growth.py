"""Growth on broadcast transactions."""

import numpy as np
import pyspark.ml.fpm
import pytest

from itemsmith.plans import baselines
from test_miners import HAND, database, rows, want


@pytest.mark.parametrize("impl", ["mllib", "grouped"])
@pytest.mark.parametrize("count", [1, 2, 3])
def test_growth_from_a_broadcast(spark, monkeypatch, impl, count):
    monkeypatch.setattr(baselines, "GROWN_PAIRS", 0)
    monkeypatch.setattr(pyspark.ml.fpm, "FPGrowth", None)  # neither the library nor conditional transactions that are sent
    monkeypatch.setattr(baselines, "grouped_growth", None)
    assert rows(baselines.mine_pattern_growth(database(spark, HAND), min_count=count, impl=impl)) == want(HAND, count)


def test_growth_merges_equal_paths():
    rng = np.random.default_rng(3)
    held = rng.random((3000, 9)) < 0.6
    bits, times = np.unique(np.packbits(held, axis=1), axis=0, return_counts=True)
    for weights, some in ((times, bits), (np.ones(len(held), np.int64), np.packbits(held, axis=1))):
        found = {tuple(sorted(s)): n for r in range(9) for sets, supports in baselines.grow_rank(some, weights, r, 200) for s, n in zip(sets.tolist(), supports.tolist(), strict=True)}
        every = [tuple(i for i in range(9) if mask >> i & 1) for mask in range(1, 512)]
        assert found == {s: n for s in every if (n := int(held[:, list(s)].all(1).sum())) >= 200}
