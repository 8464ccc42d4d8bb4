"""Checkpoints, broadcast bounds and dense ids."""

from __future__ import annotations

import os
import tempfile

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A table is broadcast only below this many bytes, by its counted rows.
BROADCAST_BYTES = 64 << 20


def cut(df: DataFrame) -> DataFrame:
    """Write the rows to the session's checkpoint folder and cut the lineage there. Only a session that names none gets a folder of its own."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        context.setCheckpointDir(df.sparkSession.conf.get("spark.checkpoint.dir", None) or os.path.join(tempfile.gettempdir(), "itemsmith-checkpoints"))
    return df.checkpoint(eager=True)


def bounded(df: DataFrame, rows: int, bytes_per_row: int) -> DataFrame:
    """Marked for broadcast if its counted size is small enough, else left to Spark."""
    return F.broadcast(df) if rows * bytes_per_row <= BROADCAST_BYTES else df


def dense_ids(df: DataFrame, order: str, name: str) -> DataFrame:
    """``df`` with ids 0, 1, ... in the order of a column of distinct values.

    Range partitions are numbered locally and shifted by the counts of those before, so that no task sees all rows.
    """
    placed = cut(df.repartitionByRange(order).withColumn("_part", F.spark_partition_id()))
    counts, shifts, total = placed.groupBy("_part").count().orderBy("_part").collect(), [], 0
    for part, n in counts:
        shifts.append((part, total))
        total += n
    if not shifts:
        return df.withColumn(name, F.lit(0).cast("int"))
    local = F.row_number().over(Window.partitionBy("_part").orderBy(order)) - 1
    offsets = F.broadcast(df.sparkSession.createDataFrame(shifts, "_part int, _shift bigint"))
    return placed.withColumn("_local", local).join(offsets, "_part").withColumn(name, (F.col("_local") + F.col("_shift")).cast("int")).drop("_part", "_local", "_shift")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
