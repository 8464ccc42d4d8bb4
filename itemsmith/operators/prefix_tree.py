"""Itemsets as a prefix tree on the driver, one level of sorted child keys for each depth."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np


@dataclass
class CandidateBatch:
    """Triples (left parent, right parent, child) with the children's items; children are numbered in order."""

    left: np.ndarray
    right: np.ndarray
    items: np.ndarray
    joined: int

    @property
    def size(self) -> int:
        return len(self.items)

    def settle(self, supports: np.ndarray, count: int) -> np.ndarray:
        """Numbers of the frequent children; the parents of the others are set to -1."""
        good = supports >= count
        self.left[~good], self.right[~good] = -1, -1
        return np.flatnonzero(good)


@dataclass
class PrefixTree:
    """Depth d + 1 is ``keys[d]``: parent's number at depth d times ``width`` plus the item, ascending, so that siblings are a run in order of their items."""

    width: int
    keys: list[np.ndarray] = field(default_factory=list)
    rows: list[np.ndarray] = field(default_factory=list)  # the itemsets of each depth, in the same order

    @staticmethod
    def from_items(count: int) -> PrefixTree:
        ids = np.arange(count, dtype=np.int64)
        return PrefixTree(max(1, count), [ids], [ids[:, None].astype(np.int32)])

    def find(self, items: np.ndarray) -> np.ndarray:
        """Number of each itemset (rows of items, ascending) at its depth, or -1: a binary search among the children at each step."""
        at, good = np.zeros(len(items), np.int64), np.ones(len(items), bool)
        for d in range(items.shape[1]):
            if d >= len(self.keys) or not len(self.keys[d]):
                return np.full(len(items), -1)
            key = at * self.width + items[:, d]
            at = np.minimum(np.searchsorted(self.keys[d], key), len(self.keys[d]) - 1)
            good &= self.keys[d][at] == key
        return np.where(good, at, -1)

    def contains(self, items) -> bool:
        return bool(self.find(np.array([items], np.int64))[0] >= 0)

    def grow(self, items: np.ndarray) -> None:
        """Add the frequent itemsets of the next depth, in lexicographic order."""
        parents = self.find(items[:, :-1].astype(np.int64))
        self.keys.append(parents * self.width + items[:, -1])
        self.rows.append(items)

    def joinable(self) -> int:
        """The number of joins, without making them."""
        sizes = np.unique(self.keys[-1] // self.width, return_counts=True)[1].astype(np.int64)
        return int((sizes * (sizes - 1) // 2).sum())

    def joins(self) -> tuple[np.ndarray, np.ndarray]:
        """Each node of the last depth with each of its right siblings."""
        parent = self.keys[-1] // self.width
        end = np.searchsorted(parent, parent, "right")
        later = end - np.arange(len(parent)) - 1
        left = np.repeat(np.arange(len(parent)), later)
        right = left + 1 + (np.arange(len(left)) - np.repeat(np.cumsum(later) - later, later))
        return left, right

    def candidates(self, prune: bool = True) -> CandidateBatch:
        """Joined siblings whose other subsets are all in the tree."""
        left, right = self.joins()
        level = self.rows[-1]
        items = np.concatenate([level[left], level[right][:, -1:]], axis=1)
        joined, keep = len(items), np.ones(len(items), bool)
        if prune:
            for drop in range(items.shape[1] - 2):  # without the last two items a subset is a parent
                open_rows = np.flatnonzero(keep)
                keep[open_rows] = self.find(np.delete(items[open_rows], drop, axis=1).astype(np.int64)) >= 0
        return CandidateBatch(left[keep], right[keep], items[keep], joined)
