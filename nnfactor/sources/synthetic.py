"""Random sparse matrices of a given shape and density, the same in every run and engine.

With d = density * n >= 1 each row has exactly d nonzeros, one in each of d
equal stretches of columns, so cells are unique without a shuffle. Below that a
row has one nonzero or none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

PRIME = 2147483647


def _mix(a: int, b: int, seed: int) -> Column:
    return ((F.col("i") % PRIME) * a + F.col("s") * b + seed) % PRIME


def sparse_matrix(spark: SparkSession, m: int, n: int, density: float, seed: int = 7, partitions: int | None = None) -> DataFrame:
    d = round(density * n)
    rows = (spark.range(0, m, 1, partitions) if partitions else spark.range(m)).withColumnRenamed("id", "i")
    value = (1 + _mix(69621, 40692, seed + 1) % 50).cast("double")
    if d < 1:
        hit = rows.withColumn("s", F.lit(0).cast("bigint")).where(_mix(16807, 1, seed) % (1 << 20) < round((1 << 20) * density * n))
        return hit.select("i", (_mix(48271, 3, seed) % n).alias("j"), value.alias("v"))
    width = n // d
    every = rows.select("i", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(d - 1).cast("bigint"))).alias("s"))
    return every.select("i", (F.col("s") * width + _mix(48271, 16807, seed) % width).alias("j"), value.alias("v"))


def sparse_matrix_sql(m: int, n: int, density: float, seed: int = 7) -> str:
    d = round(density * n)
    if d < 1:
        raise ValueError("the SQL form is for at least one nonzero a row")
    mix = lambda a, b, s: f"((i % {PRIME}) * {a} + s * {b} + {s}) % {PRIME}"
    return f"""select i, s * {n // d} + ({mix(48271, 16807, seed)}) % {n // d} j, cast(1 + ({mix(69621, 40692, seed + 1)}) % 50 as double) v
from (select cast(a.range as bigint) i, cast(b.range as bigint) s from range({m}) a, range({d}) b)"""
