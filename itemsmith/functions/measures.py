"""Closed forms: thresholds, bitmap sizes and work units."""

from __future__ import annotations

import math
from decimal import ROUND_CEILING, Decimal

import numpy as np

WORD_BITS, ROW_BITS = 64, 128


def support_count(support: float | str | Decimal, n: int) -> int:
    """Least number of transactions for a fraction of ``n``, in exact decimals; at least 1."""
    return max(1, int((Decimal(str(support)) * n).to_integral_value(rounding=ROUND_CEILING)))


def threshold(n: int, min_support: float | str | None = None, min_count: int | None = None) -> int:
    if (min_support is None) == (min_count is None):
        raise ValueError("give either min_support or min_count")
    return max(1, min_count) if min_count is not None else support_count(min_support, n)


def row_words(n: int) -> int:
    """64-bit words of a bitmap row, padded to 128 bits."""
    return -(-n // ROW_BITS) * (ROW_BITS // WORD_BITS)


def row_bytes(n: int) -> int:
    return row_words(n) * 8


def bitmap_bytes(m: int, n: int) -> int:
    return m * row_bytes(n)


def probe_bytes(m: int, items: int) -> float:
    """Bytes read by one binary search among ``m`` itemset bitmaps over ``items`` items."""
    return math.log2(m) * row_bytes(items) if m > 0 else 0.0


def loads(size: int, width: int) -> int:
    """Memory reads of ``width`` bytes that cover ``size`` bytes."""
    return -(-size // width)


def lookups(n: int, candidates: int) -> int:
    """Table lookups to count the candidates, one for each 16 bits."""
    return candidates * row_bytes(n) // 2


def vertical_units(n: int, candidates_per_level: dict[int, int]) -> int:
    """Words that counting touches in a vertical bitmap."""
    return sum(candidates_per_level.values()) * row_words(n)


def horizontal_units(pairs: int, levels: int) -> int:
    """Items that a scan for each level touches."""
    return levels * pairs


def popcount_table() -> np.ndarray:
    """Ones in each 16-bit integer, one byte each."""
    bits = np.arange(1 << 16, dtype=np.uint32)
    return sum(((bits >> i) & 1 for i in range(16)), np.zeros(1 << 16, np.uint32)).astype(np.uint8)
