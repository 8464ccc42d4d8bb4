"""Mixing sources to target weights by weighted fair queueing.

Each source sends its documents in shuffled order, pass after pass. A document's
virtual finish time is the words that its source has sent by then, over the
source's target. All documents are range-sorted by finish time and the mix takes
them until the total budget is used up, so that the sources stay near their
targets whatever their sizes.

Running sums inside a source are made in two steps (sums of hash buckets, then a
window inside each bucket), so a source with a third of all rows is never one
task. The shuffle order is a hash of the key, so reruns agree.

Edge cases: a null text or size counts 0; a null source is a source, the last;
empty documents take nothing; without words all targets are 0; rows with the
same key and text are taken alike; an empty table gives an empty result.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded, cut

#: Rows of a source in one hash bucket, about.
BUCKET_ROWS = 20_000
HASH_BITS = 52


def word_count(text):
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def shuffle_hash(key, turn: int):
    """52 bits of MD5; SQL engines agree on it."""
    return F.conv(F.substring(F.md5(F.concat(F.coalesce(key.cast("string"), F.lit("null")), F.lit(f"/{turn}"))), 1, 13), 16, 10).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...], share: float, most: float) -> tuple[DataFrame, float]:
    """(source, sid, source_size, target) and the total budget; a target stops at ``most`` times the source's size."""
    ranked = sizes.groupBy("source").agg(F.sum("size").alias("source_size")).withColumn("sid", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())))
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.pmod(F.col("sid") - 1, F.lit(len(weights))) + 1).cast("int"))
    sources = cut(ranked.withColumn("weight", weight.cast("double")))
    total = sources.agg(F.sum("source_size")).first()[0] or 0
    budget, over, full = share * total, F.lit(False), -1
    while True:  # each round fills up the sources that the last share would overfill
        left, weighed, filled = sources.agg(
            F.coalesce(F.sum(F.when(over, F.col("source_size"))), F.lit(0)), F.coalesce(F.sum(F.when(~over, F.col("weight"))), F.lit(0.0)), F.count(F.when(over, 1))).first()
        if filled == full:
            break
        rest, full = budget - most * left, filled
        level = (lambda rest, weighed: F.lit(rest) * F.col("weight") / F.lit(weighed or 1.0))(rest, weighed)
        over = over | (level > F.lit(most) * F.col("source_size"))
        share_of = F.when(over, F.lit(most) * F.col("source_size")).otherwise(level)
    return sources.select("source", "sid", "source_size", share_of.alias("target")), budget


def running(rows: DataFrame, by: str, size: str, name: str, digits: int) -> DataFrame:
    """Adds ``name``: the sum of ``size`` over the rows of the same sid up to this one, in the order of ``by``."""
    bucket = F.shiftright(F.col(by), HASH_BITS - 4 * digits) if digits else F.lit(0).cast("long")
    rows = rows.withColumn("bucket", bucket)
    sums = rows.groupBy("sid", "bucket").agg(F.sum(size).alias("bucket_sum"))
    before = Window.partitionBy("sid").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("sid", "bucket", F.coalesce(F.sum("bucket_sum").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("sid", "bucket").orderBy(by, "key").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn(name, F.sum(size).over(inside)).join(offsets, ["sid", "bucket"]).withColumn(name, F.col(name) + F.col("offset")).drop("bucket", "offset")


def mix(docs: DataFrame, key: str = "doc_id", source: str = "source", text: str = "text", weights: tuple[int, ...] = (5, 2, 1), share: float = 1.5, most: int = 2) -> DataFrame:
    """(key, source, size, source_size, target, taken) for every row; ``taken`` counts the words of each pass that takes it."""
    base = cut(docs.select(docs[key].alias("key"), docs[source].alias("source"), word_count(docs[text].cast("string")).alias("size")))
    sources, budget = source_targets(base, weights, share, float(most))
    sources = cut(sources)
    count, kinds = base.count(), sources.count()
    digits = next(d for d in range(13) if count <= BUCKET_ROWS * 16**d)
    small = bounded(sources.withColumnRenamed("source", "name"), kinds, 200)
    rows = base.join(small, F.col("source").eqNullSafe(F.col("name"))).drop("name")
    for turn in range(most):
        rows = running(rows.withColumn(f"u{turn}", shuffle_hash(F.col("key"), turn)), f"u{turn}", "size", f"sent{turn}", digits)
        rows = rows.withColumn(f"f{turn}", F.when((F.col("size") > 0) & (F.col("target") > 0), (F.col(f"sent{turn}") + turn * F.col("source_size")) / F.col("target")))
    rows = cut(rows)
    sent = reduce(DataFrame.unionByName, [rows.select(F.col(f"f{t}").alias("f"), F.col(f"u{t}").alias("u"), "size").where("f is not null") for t in range(most)])
    last = cut_point(sent, budget)
    taken = sum((F.when(F.struct(F.col(f"f{t}"), F.col(f"u{t}")) <= F.struct(F.lit(last[0]), F.lit(last[1]).cast("long")), F.col("size")).otherwise(F.lit(0)) for t in range(most)), F.lit(0).cast("long"))
    return rows.select(F.col("key").alias(key), "source", "size", "source_size", F.col("target").cast("double"), taken.cast("long").alias("taken"))


def cut_point(sent: DataFrame, budget: float) -> tuple[float, int]:
    """The last (f, u), in order, up to which all sizes together stay within the budget."""
    placed = cut(sent.repartitionByRange("f", "u").withColumn("part", F.spark_partition_id()))
    offset, last = 0, (-1.0, 0)
    for part, size, top in sorted(placed.groupBy("part").agg(F.sum("size"), F.max(F.struct("f", "u"))).collect()):  # one row for each partition
        if offset + size <= budget:
            offset, last = offset + size, tuple(top)
            continue
        inside = Window.partitionBy("part").orderBy("f", "u").rowsBetween(Window.unboundedPreceding, 0)
        found = placed.where(F.col("part") == part).withColumn("upto", F.sum("size").over(inside) + F.lit(offset)).where(F.col("upto") <= F.lit(budget)).agg(F.max(F.struct("f", "u"))).first()[0]
        return tuple(found) if found else last
    return last
