"""Joins of many siblings, which are sought by the transactions that a frequent one must share."""

import numpy as np
import pytest

from itemsmith.operators import subtrees


def bits_of(transactions: int, items: int, share: float, seed: int = 7) -> np.ndarray:
    return np.packbits(np.random.default_rng(seed).random((transactions, items)) < share, axis=1)


def walked(bits: np.ndarray, items: int, count: int, firsts=(0, 1, 5)):
    made = [x for i in firsts for x in subtrees.subtree(bits, items, i, count)]
    return sorted((r, s) for found, supports, _ in made for r, s in zip(map(tuple, found.tolist()), supports.tolist(), strict=True)), sum(joins for *_, joins in made)


@pytest.mark.parametrize("transactions, items, share, count", [(500, 700, 0.1, 8), (1200, 400, 0.1, 14), (60, 300, 0.1, 3)])
def test_keyed_joins_are_all(monkeypatch, transactions, items, share, count):
    """In one word and in more, with blocks of any size, and where keys are given up."""
    bits = bits_of(transactions, items, share)
    bits[:, 0] = np.where(np.arange(transactions) % 8 == 0, bits[:, 0] | 224, bits[:, 0])  # three items share an eighth of the transactions
    monkeypatch.setattr(subtrees, "KEYED", 1 << 40)
    found, joins = walked(bits, items, count)
    monkeypatch.setattr(subtrees, "KEYED", 16)
    for block, deeper in ((1 << 16, 1 << 12), (500, 16)):
        monkeypatch.setattr(subtrees, "BLOCK", block)
        monkeypatch.setattr(subtrees, "DEEPER", deeper)
        assert walked(bits, items, count) == (found, joins)
    assert max(len(r) for r, _ in found) > 2


def test_few_of_many_joins_are_compared(monkeypatch):
    """Of the joins of 16,000 siblings, nearly all of which are rare, and without a row that is compared with all others."""
    bits, compared, count = bits_of(600, 16_000, 0.1), [], np.bitwise_count
    own = np.unpackbits(bits[(bits[:, 0] & 128) != 0], axis=1)
    siblings = int((own[:, 1:].sum(0) >= 9).sum())
    monkeypatch.setattr(subtrees.np, "bitwise_count", lambda x: compared.append(x.size) or count(x))
    assert walked(bits, 16_000, 9, [0])[0] and siblings > 500
    assert sum(compared) < siblings * (siblings - 1) // 2 // 3


def test_small_batches_are_put_together(spark):
    bits = bits_of(200, 400, 0.1)
    sizes = subtrees.itemsets(spark, bits, [f"{i:03d}" for i in range(400)], 4, 2, "|").mapInArrow(lambda it: iter(list(it)), "k int, itemset string, support bigint")
    want, _ = walked(bits, 400, 4, range(400))
    assert sorted((tuple(map(int, r["itemset"].split("|"))), r["support"]) for r in sizes.collect()) == [w for w in want if len(w[0]) < 3]
