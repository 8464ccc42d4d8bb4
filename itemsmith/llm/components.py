"""Connected components by alternating star contraction on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def _hook(edges: DataFrame, low_side_only: bool) -> DataFrame:
    """Hang the neighbours of each node on the smallest of them. ``edges`` are (a, b) with a > b.

    With ``low_side_only`` a node looks at smaller neighbours alone, else at all and moves the larger ones.
    The smallest neighbour comes from a pre-aggregated groupBy, so that a hub is never one task's list.
    """
    seen = edges if low_side_only else edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = seen.groupBy("a").agg(F.min("b").alias("low")).select("a", F.least("a", "low").alias("low"))
    moved = seen.join(least, "a")
    if low_side_only:
        pairs = moved.select(F.col("b").alias("x"), "low").unionByName(least.select(F.col("a").alias("x"), "low"))
    else:
        pairs = moved.where("b > a").select(F.col("b").alias("x"), "low")
    return pairs.where("x <> low").select(F.greatest("x", "low").alias("a"), F.least("x", "low").alias("b")).distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of an edge, component being its smallest reachable node.

    ``edges`` has two columns of one orderable type; loops are ignored. An empty table gives an empty result.
    """
    a, b = edges.columns
    now = cut(edges.select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).where("a <> b").distinct())
    mark = None
    for _ in range(max_rounds):
        # Every node on the smallest of a star: each node appears once as ``a`` and no centre appears there.
        now = cut(_hook(_hook(now, False), True))
        new = tuple(now.agg(F.count("*"), F.coalesce(F.bit_xor(F.xxhash64("a", "b")), F.lit(0))).first())
        if new == mark:
            centres = now.select("b").distinct()
            return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(centres.select(F.col("b").alias("node"), F.col("b").alias("component")))
        mark = new
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
