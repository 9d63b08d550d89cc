"""Sparse matrices (i, j, v) from tables: one row for each nonzero cell, ids as bigint, values as double.

Each builder sums duplicates before anything else moves (map-side partial sums)
and reads only the columns it needs. DOMAINS has the row and column ids of each
matrix, empty ones included, which the cells alone cannot tell.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def cells(rows: DataFrame, i: str | Column, j: str | Column, v: str | Column) -> DataFrame:
    """Sum v over equal (i, j)."""
    col = lambda x: F.col(x) if isinstance(x, str) else x
    return rows.select(col(i).cast("bigint").alias("i"), col(j).cast("bigint").alias("j"), col(v).cast("double").alias("v")).groupBy("i", "j").agg(F.sum("v").alias("v"))


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cells(read(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey", "l_quantity")


def supp_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cells(read(spark, sf_dir, "lineitem"), "l_suppkey", "l_partkey", "l_quantity")


def cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    lines = read(spark, sf_dir, "lineitem").groupBy("l_orderkey", "l_partkey").agg(F.sum("l_quantity").alias("q"))
    return cells(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "l_partkey", "q")


def brand_number() -> Column:
    return F.regexp_extract("p_brand", r"(\d+)", 1).cast("bigint") - 1


def nation_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    part = read(spark, sf_dir, "part").select("p_partkey", brand_number().alias("b"))
    x = cust_part(spark, sf_dir)
    return cells(x.join(customer, x.i == customer.c_custkey).join(part, x.j == part.p_partkey), "c_nationkey", "b", "v")


def user_hour(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user by hour since the epoch."""
    events = read(spark, sf_dir, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    hour = F.floor(F.unix_seconds("ts") / 3600)
    return cells(events, "user_id", hour, F.lit(1.0))


#: Event types in order of their column ids.
EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def user_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read(spark, sf_dir, "events")
    return cells(events.where(F.col("event_type").isin(*EVENT_TYPES)), "user_id", F.array_position(F.array(*(F.lit(t) for t in EVENT_TYPES)), F.col("event_type")) - 1, F.lit(1.0))


def vec_split(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signed vectors as nonnegative rows: component c in column c if positive, in column 64 + c if negative."""
    parts = read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("i"), F.posexplode("embedding").alias("c", "x")).where("x <> 0")
    return parts.select("i", (F.col("c") + F.when(F.col("x") > 0, 0).otherwise(64)).cast("bigint").alias("j"), F.abs(F.col("x").cast("double")).alias("v"))


def range_ids(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id"))


def ids_of(spark: SparkSession, sf_dir: str, name: str, column: str) -> DataFrame:
    return read(spark, sf_dir, name).select(F.col(column).cast("bigint").alias("id")).distinct()


@dataclass(frozen=True)
class Matrix:
    """How to get a matrix, its row ids and its column ids; and the same as SQL."""

    build: Callable
    rows: Callable
    cols: Callable
    sql: str
    rows_sql: str
    cols_sql: str


def _dim(table: str, column: str) -> Callable:
    return lambda spark, sf_dir: ids_of(spark, sf_dir, table, column)


_SUM = "select cast({i} as bigint) i, cast({j} as bigint) j, cast(sum({v}) as double) v from {t} group by 1, 2"
_IDS = "select distinct cast({c} as bigint) id from {t}"
_PARTS, _PARTS_SQL = _dim("part", "p_partkey"), _IDS.format(c="p_partkey", t="part")
_CUST_LINES = "lineitem join orders on l_orderkey = o_orderkey"

MATRICES = {
    "order_part": Matrix(order_part, _dim("orders", "o_orderkey"), _PARTS, _SUM.format(i="l_orderkey", j="l_partkey", v="l_quantity", t="lineitem"), _IDS.format(c="o_orderkey", t="orders"), _PARTS_SQL),
    "supp_part": Matrix(supp_part, _dim("supplier", "s_suppkey"), _PARTS, _SUM.format(i="l_suppkey", j="l_partkey", v="l_quantity", t="lineitem"), _IDS.format(c="s_suppkey", t="supplier"), _PARTS_SQL),
    "cust_part": Matrix(cust_part, _dim("customer", "c_custkey"), _PARTS, _SUM.format(i="o_custkey", j="l_partkey", v="l_quantity", t=_CUST_LINES), _IDS.format(c="c_custkey", t="customer"), _PARTS_SQL),
    "nation_brand": Matrix(
        nation_brand,
        _dim("nation", "n_nationkey"),
        lambda spark, sf_dir: range_ids(spark, 25),
        _SUM.format(i="c_nationkey", j=r"cast(regexp_extract(p_brand, '(\d+)', 1) as bigint) - 1", v="l_quantity", t=f"{_CUST_LINES} join customer on o_custkey = c_custkey join part on l_partkey = p_partkey"),
        _IDS.format(c="n_nationkey", t="nation"),
        "select cast(range as bigint) id from range(25)",
    ),
    "user_hour": Matrix(
        user_hour,
        _dim("events", "user_id"),
        lambda spark, sf_dir: user_hour(spark, sf_dir).select(F.col("j").alias("id")).distinct(),
        _SUM.format(i="user_id", j="cast(floor(epoch(ts) / 3600) as bigint)", v="1.0", t="events"),
        _IDS.format(c="user_id", t="events"),
        "select distinct cast(floor(epoch(ts) / 3600) as bigint) id from events",
    ),
    "user_type": Matrix(
        user_type,
        _dim("events", "user_id"),
        lambda spark, sf_dir: range_ids(spark, 5),
        _SUM.format(i="user_id", j="list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1", v="1.0", t="events where event_type in ('click', 'error', 'purchase', 'signup', 'view')"),
        _IDS.format(c="user_id", t="events"),
        "select cast(range as bigint) id from range(5)",
    ),
    "vec_split": Matrix(
        vec_split,
        _dim("embeddings", "vec_id"),
        lambda spark, sf_dir: range_ids(spark, 128),
        "select i, cast(c + case when x > 0 then 0 else 64 end as bigint) j, abs(cast(x as double)) v from (select vec_id i, unnest(embedding) x, unnest(range(64)) c from embeddings) where x <> 0",
        _IDS.format(c="vec_id", t="embeddings"),
        "select cast(range as bigint) id from range(128)",
    ),
}
