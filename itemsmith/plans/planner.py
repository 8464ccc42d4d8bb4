"""Layout and strategy from measured statistics. Every rule changes the plan alone, never the answer."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.measures import row_bytes, row_words

#: Itemset bitmaps up to this many bytes, and candidates that a driver's tree may hold.
ITEMSET_BYTES, TREE_CANDIDATES = 64, 20_000_000
#: Bytes of a level's bit rows in one segment that may be carried on. More are cheaper made again from the items than kept.
CARRY_BYTES = 32 << 20
#: Cost of a shuffled pair row against a word of a bit row.
PAIR_COST = 40


@dataclass
class Stats:
    n: int
    m: int
    pairs: int  # (tid, item) rows
    pair_rows: int  # sum of length * (length - 1) / 2

    @property
    def density(self) -> float:
        return self.pairs / (self.n * self.m) if self.n and self.m else 0.0


@dataclass
class Plan:
    miner: str
    pair_strategy: str
    encoding: str
    carry: str


def pair_strategy(stats: Stats) -> str:
    return "horizontal" if stats.pair_rows * PAIR_COST < stats.m * (stats.m - 1) / 2 * row_words(stats.n) else "vertical"


def choose_carry(rows: int, segment_words: int) -> str:
    return "tranlist" if rows * segment_words * 8 <= CARRY_BYTES else "items"


def choose_plan(stats: Stats, segment_words: int = 1 << 10) -> Plan:
    miner = "bitmap" if row_bytes(stats.m) <= ITEMSET_BYTES else "tree"
    return Plan(miner, pair_strategy(stats), "dense" if stats.density > 1 / 64 else "auto", choose_carry(stats.m, segment_words))
