"""Grouping, interval and as-of operators around mining."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.session import cut
from .layout import item_supports


def cube_supports(df: DataFrame, columns: list[str]) -> DataFrame:
    """(k, itemset, support) of all subsets of the attributes: each grouping of a cube is an itemset."""
    return _grouped(df.cube(*columns), columns)


def rollup_supports(df: DataFrame, columns: list[str]) -> DataFrame:
    """The same, restricted to prefixes of the attributes."""
    return _grouped(df.rollup(*columns), columns)


def grouping_set_supports(df: DataFrame, columns: list[str], sets: list[list[str]]) -> DataFrame:
    """The same, of the sets named."""
    return _grouped(df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in columns]), columns)


def _grouped(grouped, columns: list[str]) -> DataFrame:
    counted = grouped.agg(*[F.grouping(c).alias(f"_{c}") for c in columns], F.count("*").alias("support"))
    parts = F.array_sort(F.filter(F.array(*[F.when(F.col(f"_{c}") == 0, F.concat(F.lit(f"{c}="), F.coalesce(F.col(c).cast("string"), F.lit("null")))) for c in columns]), lambda x: x.isNotNull()))
    return counted.select(F.size(parts).cast("int").alias("k"), F.array_join(parts, "|").alias("itemset"), "support").where("k > 0")


def events_in_windows(events: DataFrame, spans: DataFrame, bucket: str = "hour") -> DataFrame:
    """Events of each span with start <= ts < end. Spans are cut into the buckets that they touch, so that the join is on equal keys and then tests the ends."""
    touched = F.sequence(F.date_trunc(bucket, "start"), F.date_trunc(bucket, "end"), F.expr(f"interval 1 {bucket}"))
    keyed = spans.withColumn("_bucket", F.explode(touched))
    met = events.withColumn("_bucket", F.date_trunc(bucket, "ts")).join(keyed, "_bucket")
    return met.where((F.col("ts") >= F.col("start")) & (F.col("ts") < F.col("end"))).drop("_bucket")


def threshold_as_of(batches: DataFrame, thresholds: DataFrame) -> DataFrame:
    """The threshold in force at each batch's time, null before the first. ``thresholds`` are (since, min_count); of several at one time the largest holds.

    Both sides are dealt by ranges of time; a range looks back into those before it by their last threshold alone, so neither side is held in one task or broadcast.
    """
    change = F.col("_change")
    both = thresholds.select(F.col("since").alias("_time"), F.struct(F.lit(1).alias("is"), "min_count").alias("_change"), F.lit(None).cast(batches.schema.simpleString()).alias("_row")).unionByName(
        batches.select(F.col("batch_time").alias("_time"), F.lit(None).cast("struct<is:int,min_count:" + thresholds.schema["min_count"].dataType.simpleString() + ">").alias("_change"), F.struct(*batches.columns).alias("_row")))
    placed = cut(both.repartitionByRange("_time").withColumn("_part", F.spark_partition_id()))
    ends, carried, last = placed.groupBy("_part").agg(F.max_by(change, F.when(change.isNotNull(), F.struct("_time", change["min_count"]))).alias("last")).orderBy("_part").collect(), [], None
    for row in ends:  # one for each range
        carried.append((row["_part"], last))
        last = row["last"]["min_count"] if row["last"] else last
    spark, kind = batches.sparkSession, thresholds.schema["min_count"].dataType.simpleString()
    before = F.broadcast(spark.createDataFrame(carried, f"_part int, _carried {kind}"))
    upto = Window.partitionBy("_part").orderBy(F.col("_time"), change["min_count"].asc_nulls_last()).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    seen = F.last(change["min_count"], ignorenulls=True).over(upto)
    return placed.withColumn("_seen", seen).join(before, "_part").where("_row is not null").select("_row.*", F.coalesce("_seen", "_carried").alias("min_count"))


def approx_items(db: DataFrame, error: float = 0.02) -> DataFrame:
    """Estimated number of items, to size a dictionary before it is built."""
    return db.agg(F.approx_count_distinct("item", error).alias("items"))


def density_profile(db: DataFrame) -> DataFrame:
    """(n, m, pairs, avg_len, density): average length over number of items."""
    lengths = db.groupBy("tid").agg(F.count("*").alias("len")).agg(F.count("*").alias("n"), F.sum("len").alias("pairs"))
    items = item_supports(db).agg(F.count("*").alias("m"))
    joined = lengths.crossJoin(items)  # one row each
    return joined.select("n", "m", "pairs", F.round(F.col("pairs") / F.col("n"), 9).alias("avg_len"), F.round(F.col("pairs") / F.col("n") / F.col("m"), 9).alias("density"))


def bitmap_union(bitmaps: DataFrame) -> DataFrame:
    """(bucket, ones) of the transactions that hold any of the items."""
    return bitmaps.groupBy("bucket").agg(F.bitmap_count(F.bitmap_or_agg("bits")).alias("ones"))


def bitmap_intersection(bitmaps: DataFrame, items: int) -> DataFrame:
    """(bucket, ones) of the transactions that hold all of ``items`` items."""
    met = bitmaps.groupBy("bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count("*").alias("held"))
    return met.where(F.col("held") == items).select("bucket", F.bitmap_count("bits").alias("ones"))
