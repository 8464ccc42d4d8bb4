"""Transactions from tables: attribute, token, sign and JSON items."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def attribute_items(df: DataFrame, tid: str, attributes: dict[str, Column]) -> DataFrame:
    """(tid, item) with an item ``name=value`` for each attribute that is not null."""
    items = F.array(*[F.when(c.isNotNull(), F.concat(F.lit(f"{name}="), c.cast("string"))) for name, c in attributes.items()])
    return df.select(F.col(tid).alias("tid"), F.explode(items).alias("item")).where("item is not null")


def token_items(df: DataFrame, tid: str, text: str, pattern: str = r"[\p{L}]+") -> DataFrame:
    """(tid, item) of the distinct words of a text; distinct inside the row, so that nothing is shuffled."""
    return df.select(F.col(tid).alias("tid"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(pattern), F.lit(0)))).alias("item"))


def sign_items(df: DataFrame, tid: str, vector: str, width: int = 2) -> DataFrame:
    """(tid, item) of the dimensions with a positive value, zero-padded to ``width`` digits; a longer number keeps all of its digits."""
    at = F.col("at").cast("string")
    return df.select(F.col(tid).alias("tid"), F.posexplode(vector).alias("at", "value")).where("value > 0").select("tid", F.lpad(at, F.greatest(F.lit(width), F.length(at)), F.lit("0")).alias("item"))


def escape_items(db: DataFrame) -> DataFrame:
    """Items with the sign that joins a set's items, and the escape sign itself, written as %7C and %25."""
    return db.withColumn("item", F.replace(F.replace("item", F.lit("%"), F.lit("%25")), F.lit("|"), F.lit("%7C")))


def json_items(df: DataFrame, tid: str, payload: str, path: str) -> DataFrame:
    """(tid, item) of a field of a JSON column."""
    return df.select(F.col(tid).alias("tid"), F.get_json_object(payload, path).alias("item")).where("item is not null").distinct()


def band(column: Column | str, width: float, top: int) -> Column:
    """Number of the band of a value, all high ones in the last."""
    return F.least(F.lit(top), F.floor(F.col(column) / width) if isinstance(column, str) else F.floor(column / width))


def with_items(db: DataFrame, items: list[str]) -> DataFrame:
    """The transactions that hold all the items."""
    wanted = db.sparkSession.createDataFrame([(i,) for i in dict.fromkeys(items)], "item string")
    full = db.join(F.broadcast(wanted), "item", "left_semi").groupBy("tid").agg(F.count_distinct("item").alias("held")).where(F.col("held") == len(set(items)))
    return db.join(full.select("tid"), "tid", "left_semi")


def without_items(db: DataFrame, items: list[str]) -> DataFrame:
    """The transactions that hold none of the items."""
    return db.join(db.where(F.col("item").isin(*items)).select("tid").distinct(), "tid", "left_anti") if items else db
