"""Vectorised bit kernels: AND, ones, and counting of candidates and of all pairs."""

from __future__ import annotations

import numpy as np

from ..functions.measures import popcount_table

#: Words of one block of gathered rows, about: 32 MB.
BLOCK_WORDS = 1 << 22
#: Words that are gathered at once from rows that were made for a block: 1 MB, which the processor's cache holds.
MADE_WORDS = 1 << 17


def intersect(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Bit rows of the transactions that hold both."""
    return left & right


def ones_table16(rows: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Ones of each row by a table of 16-bit integers."""
    return table[rows.view(np.uint16)].sum(-1, dtype=np.int64)


def ones_popcount(rows: np.ndarray, table: np.ndarray | None = None) -> np.ndarray:
    """Ones of each row by the processor's instruction. The words must be unsigned: of a signed word the bits of its absolute value would be counted."""
    return np.bitwise_count(rows).sum(-1, dtype=np.int64)


COUNTERS = {"table16": ones_table16, "popcount": ones_popcount}


def counter(name: str):
    table = popcount_table() if name == "table16" else None
    return lambda rows: COUNTERS[name](rows, table)


def full_matrix(ids: np.ndarray, matrix: np.ndarray, rows: int) -> np.ndarray:
    """All ``rows`` bit rows, zero where the segment has none."""
    if len(ids) == rows:
        return matrix
    full = np.zeros((rows, matrix.shape[1] if matrix.size else 2), np.uint64)
    full[ids] = matrix
    return full


def count_itemsets(matrix: np.ndarray, items: np.ndarray, ones, block: int = BLOCK_WORDS) -> np.ndarray:
    """Support of each row of ``items`` (candidates, K): the AND of K bit rows, nothing kept."""
    out, step = np.empty(len(items), np.int64), max(1, block // max(1, matrix.shape[1]))
    for at in range(0, len(items), step):
        part = items[at : at + step]
        rows = matrix[part[:, 0]]
        for k in range(1, part.shape[1]):
            rows &= matrix[part[:, k]]
        out[at : at + step] = ones(rows)
    return out


def made_rows(matrix: np.ndarray, steps, at: np.ndarray) -> np.ndarray:
    """Rows ``at`` of the last level of ``steps``, each of which has the parents of a level's rows in the level before: only what these rows need is made, level by level."""
    if not len(steps):
        return matrix[at]
    parents = steps[-1][at]
    needed, place = np.unique(parents, return_inverse=True)
    rows, place = made_rows(matrix, steps[:-1], needed), place.reshape(parents.shape)
    made = rows[place[:, 0]]
    for column in place.T[1:]:
        made &= rows[column]
    return made


def count_made(matrix: np.ndarray, steps, items: np.ndarray, ones) -> np.ndarray:
    """Support of each row of ``items`` (candidates, rows of the last level of ``steps``), a block of candidates after the other, so that a block's parents alone are held."""
    if not len(steps):
        return count_itemsets(matrix, items, ones)
    out, step = np.empty(len(items), np.int64), max(1, BLOCK_WORDS // max(1, matrix.shape[1]))
    for at in range(0, len(items), step):
        part = items[at : at + step]
        needed, place = np.unique(part, return_inverse=True)
        out[at : at + step] = count_itemsets(made_rows(matrix, steps, needed), place.reshape(part.shape), ones, MADE_WORDS)
    return out


def count_pairs(matrix: np.ndarray, ones, start: int = 0, stop: int | None = None) -> np.ndarray:
    """Supports of all pairs i < j with start <= i < stop, in order, without a list of candidates."""
    m = len(matrix)
    stop = m if stop is None else stop
    parts = [ones(matrix[i + 1 :] & matrix[i]) for i in range(start, min(stop, m - 1))]
    return np.concatenate(parts) if parts else np.zeros(0, np.int64)


def pair_ranges(m: int, most: int):
    """Ranges of i whose pairs number at most ``most``, or one i."""
    start = 0
    while start < m - 1:
        stop, pairs = start + 1, m - 1 - start
        while stop < m - 1 and pairs + m - 1 - stop <= most:
            pairs, stop = pairs + m - 1 - stop, stop + 1
        yield start, stop
        start = stop


def pair_ids(at: np.ndarray, m: int, start: int = 0) -> np.ndarray:
    """(i, j) of positions in the order of ``count_pairs``."""
    starts = np.concatenate([[0], np.cumsum(np.arange(m - 1 - start, 0, -1))])
    i = np.searchsorted(starts, at, "right") - 1
    return np.stack([i + start, at - starts[i] + i + start + 1], axis=1).astype(np.int32)
