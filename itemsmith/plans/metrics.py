"""Cost measures: data profiles, layout sizes, work units, and timed runs."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import measures
from ..operators.layout import item_supports
from .result import MiningResult

PROFILE = "db string, n bigint, m bigint, avg_len double, density double, horizontal_bytes bigint, text_bytes bigint, bitmap_bytes bigint, layout_ratio double"


def profile(db: DataFrame, name: str) -> tuple:
    """A row of PROFILE. Horizontal bytes at 4 for each pair, and as text with a separator after each item's number."""
    n, pairs = db.groupBy("tid").agg(F.count("*").alias("len")).agg(F.count("*"), F.coalesce(F.sum("len"), F.lit(0))).first()
    m, text = item_supports(db).agg(F.count("*"), F.coalesce(F.sum((F.length("item") + 1) * F.col("support")), F.lit(0))).first()
    bits = measures.bitmap_bytes(m, n)
    return name, n, m, round(pairs / n, 9) if n else 0.0, round(pairs / n / m, 9) if n and m else 0.0, 4 * pairs, int(text), bits, round(bits / (4 * pairs), 9) if pairs else 0.0


def profiles(spark: SparkSession, databases: dict[str, DataFrame]) -> DataFrame:
    return spark.createDataFrame([profile(db, name) for name, db in databases.items()], PROFILE)


def probe_cost(spark: SparkSession, sizes: list[tuple[int, int]]) -> DataFrame:
    """(m, items, bytes) of a subset probe, rounded to whole bytes."""
    return spark.createDataFrame([(m, i, round(measures.probe_bytes(m, i))) for m, i in sizes], "m bigint, items bigint, bytes bigint")


def work_units(spark: SparkSession, result: MiningResult, pairs: int, m: int) -> DataFrame:
    """(measure, units) of a run: words and lookups of vertical counting against items of a horizontal scan, and what was sent."""
    candidates = {c.k: c.candidates for c in result.counters if c.k > 1}
    rows = [
        ("vertical_words", measures.vertical_units(result.n, candidates)),
        ("table_lookups", measures.lookups(result.n, sum(candidates.values()))),
        ("horizontal_items", measures.horizontal_units(pairs, len(candidates))),
        ("false_candidates", sum(c.candidates - c.frequent for c in result.counters)),
        ("pruned_candidates", sum(c.joined - c.candidates for c in result.counters)),
        ("wide_loads", measures.loads(measures.bitmap_bytes(m, result.n), 16)),
        ("narrow_loads", measures.loads(measures.bitmap_bytes(m, result.n), 4)),
    ]
    return spark.createDataFrame([(k, int(v)) for k, v in rows], "measure string, units bigint")


@dataclass
class Timed:
    mean: float
    spread: float
    result: MiningResult


def repeated(run: Callable[[], MiningResult], runs: int = 3) -> Timed:
    """Mean of total times without conversion, input and output, and the spread over the mean."""
    results = [run() for _ in range(runs)]
    times = [r.timings.total for r in results]
    mean = sum(times) / runs
    return Timed(mean, (max(times) - min(times)) / mean if mean else 0.0, results[-1])


def speedup(a: Timed, b: Timed) -> float:
    """How often ``b`` fits into ``a``."""
    return a.mean / b.mean if b.mean else float("inf")


def timings_split(spark: SparkSession, runs: dict[str, Callable[[], MiningResult]]) -> DataFrame:
    """(miner, total, transfer, candidate, counting, conversion, counting_share, elapsed) of one run each. A result that is made while it is read is read, as counting."""
    rows = []
    for name, run in runs.items():
        start = time.perf_counter()
        found = run()
        t = found.timings
        if found.bits is not None:
            with t.spent("total"), t.spent("counting"):
                found.frame.write.format("noop").mode("overwrite").save()
        rows.append((name, t.total, t.transfer, t.candidate, t.counting, t.conversion, t.counting_share, time.perf_counter() - start))
    return spark.createDataFrame(rows, "miner string, total double, transfer double, candidate double, counting double, conversion double, counting_share double, elapsed double")
