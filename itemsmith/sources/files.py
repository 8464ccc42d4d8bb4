"""Reading and writing transactions, bitmaps and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_item_lists(spark: SparkSession, path: str) -> DataFrame:
    """(tid, items) of a text file with a transaction of space-separated items in each line; empty lines are transactions without items."""
    lines = spark.read.text(path)
    items = F.array_distinct(F.filter(F.split(F.trim("value"), r"\s+"), lambda x: x != ""))
    return lines.select(F.monotonically_increasing_id().alias("tid"), items.alias("items"))


def write_item_lists(db: DataFrame, path: str) -> None:
    """(tid, items) as such a text file."""
    db.select(F.array_join("items", " ").alias("value")).write.text(path)


def read_long(spark: SparkSession, path: str, form: str = "parquet", tid: str = "tid", item: str = "item") -> DataFrame:
    """(tid, item) from a Parquet, CSV or JSON source of pairs."""
    reader = spark.read.option("header", True) if form == "csv" else spark.read
    return reader.format(form).load(path).select(F.col(tid).alias("tid"), F.col(item).cast("string").alias("item"))


def stream_long(spark: SparkSession, path: str, schema: str, form: str = "parquet", files: int = 1) -> DataFrame:
    """A stream over a folder of files, some files in each batch."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).format(form).load(path)


def write_result(result: DataFrame, path: str, form: str = "parquet") -> None:
    writer = result.write.mode("overwrite").format(form)
    (writer.option("header", True) if form == "csv" else writer).save(path)
