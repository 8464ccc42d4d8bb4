"""Helpers shared by the training-data operators."""

from __future__ import annotations

import os
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A table is broadcast only below this many bytes, estimated from its counted rows.
BROADCAST_BYTES = 32 << 20

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def ascii_lower(col):
    """Lower-case A-Z and nothing else."""
    return F.translate(col, UPPER, LOWER)


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Use the folder that the session names; only a session without one (tests) gets a folder of its own."""
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isDefined():
        return
    named = spark.conf.get("spark.checkpoint.dir", None)
    context.setCheckpointDir(named or os.path.join(tempfile.gettempdir(), "itemsmith-checkpoints"))


def cut(df: DataFrame) -> DataFrame:
    """Write the rows to the shared checkpoint folder and cut the lineage there."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder beside the checkpoints."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"


def bounded(df: DataFrame, rows: int, bytes_per_row: int) -> DataFrame:
    """Mark a table of a counted size for broadcast if it is small enough; leave the join to Spark otherwise."""
    return F.broadcast(df) if rows * bytes_per_row <= BROADCAST_BYTES else df


def digest(*columns: str):
    """A 256-bit name of the values of a row, as text. Null differs from every value."""
    parts = [F.coalesce(F.concat(F.length(F.col(c).cast("string")).cast("string"), F.lit(":"), F.col(c).cast("string")), F.lit("-")) for c in columns]
    return F.sha2(F.concat(*parts), 256)


#: A key with more than this share of all rows is hot; there are at most as many hot keys as its inverse.
HOT = 1000


def join_skewed(rows: DataFrame, classes: DataFrame, on: str, n: str, total: int) -> DataFrame:
    """``rows`` with the columns of ``classes``, which has one row for each value of ``on`` and in ``n`` how many rows hold it.

    Rows of hot values, of which there are fewer than HOT, meet a broadcast; the others are shuffled, none of them with more than one in HOT of all rows.
    """
    hot = F.broadcast(classes.where(F.col(n) * HOT > total))
    cold = rows.join(hot.select(on), on, "left_anti").join(classes.where(F.col(n) * HOT <= total), on)
    return cold.unionByName(rows.join(hot, on)).drop(n)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@contextmanager
def small_batches(spark: SparkSession, size: int = 8 << 20):
    """Inside, Arrow batches have at most ``size`` bytes; the session's own setting holds again afterwards. For steps that are run inside, not for plans that leave."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    before = spark.conf.get(name, None)
    spark.conf.set(name, size)
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


#: Rows and characters of one piece of an Arrow batch, about. Spark itself bounds a batch by its bytes (spark.sql.execution.arrow.maxBytesPerBatch).
PIECE_ROWS, PIECE_CHARS = 256, 200_000


def pieces(batch, place: int):
    """(slice, texts) of a batch by the size of its text column, so that a task holds the texts of few rows at a time and sends back small batches."""
    lengths, at = batch.column(place), 0
    while at < len(batch):
        part = batch.slice(at, PIECE_ROWS)
        texts, size, end = lengths.slice(at, PIECE_ROWS).to_pylist(), 0, 0
        while end < len(texts) and (end == 0 or size < PIECE_CHARS):
            size, end = size + len(texts[end] or ""), end + 1
        yield part.slice(0, end), texts[:end]
        at += end
