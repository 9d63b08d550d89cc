"""Reliable cuts of lineage, and inputs with known columns."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.session import checkpoint, discard

__all__ = ["MOST_BROADCAST", "TASK_ROWS", "checkpoint", "compact", "crc32_mod", "discard", "gather", "join_hot", "load", "shared"]

#: Slim rows (an id or two and a number) that may be broadcast; more are joined by shuffle.
MOST_BROADCAST = 1_000_000
#: Rows of one key that a join may have in one task.
MOST_ROWS = 100_000
#: Slim rows (a few numbers and a short key) that a task should have at least.
TASK_ROWS = 100_000
#: Bytes that a task should have at least, where rows are not slim.
TASK_BYTES = 32 << 20


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc32_mod(column: str, n: int):
    """crc32 of the id as text, modulo n; a null id counts as empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")) % n


def shared(few: DataFrame, most: int = MOST_BROADCAST) -> DataFrame:
    """few, to be broadcast if it has at most `most` rows."""
    return F.broadcast(few) if few.count() <= most else few


def gather(done: DataFrame, rows: int, size: int = 0) -> DataFrame:
    """done, a written table of so many rows and, where they are not slim, bytes, in no more tasks than these ask for.

    One task's worth is planned without any exchange; larger tables keep their partitions.
    """
    return done.coalesce(max(1, math.ceil(rows / TASK_ROWS), math.ceil(size / TASK_BYTES)))


def compact(df: DataFrame) -> DataFrame:
    """checkpoint(df), read in as many tasks as its rows ask for; for slim rows."""
    done = checkpoint(df)
    return gather(done, done.count())


def join_hot(many: DataFrame, one: DataFrame, key: str, by: str, most: int = MOST_ROWS) -> DataFrame:
    """Inner join with `one`, which has one row for each key; keys with many rows are dealt over tasks by the column `by`."""
    hot = checkpoint(many.groupBy(key).agg(F.ceil(F.count("*") / most).cast("int").alias("_parts")).where("_parts > 1"))
    if hot.isEmpty():
        return many.join(one, key)
    hot = shared(hot)
    deal = F.coalesce("_parts", F.lit(1))
    left = many.join(hot, key, "left").withColumn("_part", F.pmod(F.xxhash64(by), deal).cast("int")).drop("_parts")
    right = one.join(hot, key, "left").withColumn("_part", F.explode(F.sequence(F.lit(0), deal - 1))).drop("_parts")
    return left.join(right, [key, "_part"]).drop("_part")
