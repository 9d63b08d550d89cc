"""Relational operators around matrices and factors, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F
from pyspark.sql.functions import udtf

from nnfactor.sources import tables as t
from nnfactor.sources.text import WORD_SQL, doc_words

_NB, _SP, _UT = t.MATRICES["nation_brand"].sql, t.MATRICES["supp_part"].sql, t.MATRICES["user_type"].sql


def cube_mass(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mass of X by row, by column and in all."""
    return t.nation_brand(spark, sf_dir).cube("i", "j").agg(F.sum("v").alias("v"))


def rollup_mass(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mass by region and nation, by region, and in all."""
    nation = t.read(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("i"), F.col("n_regionkey").cast("bigint").alias("region"))
    return t.nation_brand(spark, sf_dir).join(F.broadcast(nation), "i").rollup("region", "i").agg(F.sum("v").alias("v"))


def grouping_sets_mass(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mass by row and by column, in one pass."""
    return spark.sql("select i, j, sum(v) v from {x} group by grouping sets ((i), (j))", x=t.nation_brand(spark, sf_dir))


def top_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 heaviest cells, ties by ids."""
    return t.supp_part(spark, sf_dir).orderBy(F.desc("v"), "i", "j").limit(20)


def running_share(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cumulative share of the 100 most frequent words' counts."""
    top = doc_words(spark, sf_dir).groupBy("word").agg(F.sum("v").alias("v")).orderBy(F.desc("v"), "word").limit(100)
    order = W.orderBy(F.desc("v"), "word").rowsBetween(W.unboundedPreceding, 0)
    return top.withColumn("part", F.sum("v").over(order)).crossJoin(F.broadcast(top.agg(F.sum("v").alias("total")))).select("word", F.round(F.col("part") / F.col("total"), 9).alias("share"))


#: Bands of cell values: lower end included, upper end not.
BANDS = ((0, 25), (25, 50), (50, 100), (100, 200), (200, 1_000_000))


def range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells in each band of values (a join on a range with a table of fixed size)."""
    bands = spark.createDataFrame([(float(a), float(b)) for a, b in BANDS], "lo double, hi double")
    x = t.supp_part(spark, sf_dir)
    return x.join(F.broadcast(bands), (x.v >= bands.lo) & (x.v < bands.hi)).groupBy("lo", "hi").agg(F.count("*").alias("n"), F.sum("v").alias("v"))


def asof_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events counted by the version of a model that was the latest at their time.

    Versions come every five days; each event's bucket of five days names the only
    versions that can be its latest, so the join is on equal keys.
    """
    step = 5 * 86400
    events = t.read(spark, sf_dir, "events").select((F.floor(F.unix_seconds(F.col("ts").cast("timestamp")))).alias("at")).withColumn("bucket", F.floor(F.col("at") / step))
    versions = events.select("bucket").distinct().select((F.col("bucket") * step + 3600).alias("valid_from"))
    versions = versions.withColumn("bucket", F.floor(F.col("valid_from") / step))
    reach = versions.unionByName(versions.withColumn("bucket", F.col("bucket") + 1))
    spans = reach.groupBy("bucket").agg(F.sort_array(F.collect_set("valid_from")).alias("froms"))
    latest = F.array_max(F.filter("froms", lambda x: x <= F.col("at")))
    return events.join(spans, "bucket", "left").select(latest.alias("valid_from")).groupBy("valid_from").agg(F.count("*").alias("n"))


def semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders that have a nonzero."""
    ids = t.ids_of(spark, sf_dir, "orders", "o_orderkey")
    lines = t.read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("id"))
    return ids.join(lines, "id", "left_semi")


def anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders without one: empty rows of the matrix."""
    ids = t.ids_of(spark, sf_dir, "orders", "o_orderkey")
    lines = t.read(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("id"))
    return ids.join(lines, "id", "left_anti")


def union_increment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """X and an increment of it, added cell by cell."""
    x = t.nation_brand(spark, sf_dir)
    more = x.where("i % 2 = 0").withColumn("v", F.col("v") * 2)
    return x.unionByName(more).groupBy("i", "j").agg(F.sum("v").alias("v"))


def except_support(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells that only the lighter part of the matrix has."""
    x = t.supp_part(spark, sf_dir)
    return x.select("i", "j").exceptAll(x.where("v > 30").select("i", "j"))


def pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells as a wide table, a column for each event type."""
    wide = t.user_type(spark, sf_dir).groupBy("i").pivot("j", list(range(len(t.EVENT_TYPES)))).agg(F.sum("v"))
    return wide.select("i", *(F.coalesce(F.col(str(n)), F.lit(0.0)).alias(name) for n, name in enumerate(t.EVENT_TYPES)))


def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of the property k by event type."""
    rows = t.read(spark, sf_dir, "events").select("event_type", F.get_json_object("props", "$.k").cast("bigint").alias("k"))
    return rows.groupBy("event_type").agg(F.sum("k").alias("k"), F.count("k").alias("n"))


def pack(x: DataFrame) -> DataFrame:
    """Rows as parallel arrays (i, idx, val), sorted by column. A row has to fit a task; use it on matrices of bounded row length."""
    rows = x.groupBy("i").agg(F.sort_array(F.collect_list(F.struct("j", "v"))).alias("a"))
    return rows.select("i", F.col("a.j").alias("idx"), F.col("a.v").alias("val"))


@udtf(returnType="j bigint, v double", useArrow=False)
class Unpack:
    """Cells of a packed row."""

    def eval(self, idx: list, val: list):
        yield from zip(idx, val, strict=True)


def unpack_by_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packed rows and back, by a table function; arrays_zip with explode does the same in the JVM."""
    spark.udtf.register("unpack_row", Unpack)
    return spark.sql("select i, u.j, u.v from {p}, lateral unpack_row(idx, val) u", p=pack(t.supp_part(spark, sf_dir)))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("i", F.explode(F.arrays_zip("idx", "val")).alias("s")).select("i", F.col("s.idx").alias("j"), F.col("s.val").alias("v"))


_BAND_SQL = ", ".join(f"({a}.0::double, {b}.0::double)" for a, b in BANDS)
QUERIES = {
    "op_cube_mass": (cube_mass, f"select i, j, sum(v) v from ({_NB}) group by cube (i, j)"),
    "op_rollup_mass": (rollup_mass, f"select cast(n_regionkey as bigint) region, i, sum(v) v from ({_NB}) join nation on i = n_nationkey group by rollup (region, i)"),
    "op_grouping_sets": (grouping_sets_mass, f"select i, j, sum(v) v from ({_NB}) group by grouping sets ((i), (j))"),
    "op_topk_cells": (top_cells, f"select * from ({_SP}) order by v desc, i, j limit 20"),
    "op_running_share": (
        running_share,
        f"with w as (select word, sum(v) v from ({WORD_SQL['doc_term']}) group by word order by v desc, word limit 100) select word, round(sum(v) over (order by v desc, word rows unbounded preceding) / sum(v) over (), 9) share from w",
    ),
    "op_range_join": (range_join, f"select lo, hi, count(*) n, sum(v) v from ({_SP}) join (values {_BAND_SQL}) b(lo, hi) on v >= lo and v < hi group by lo, hi"),
    "op_asof_join": (
        asof_join,
        """with e as (select cast(floor(epoch(ts)) as bigint) at_ from events), s as (select distinct cast(floor(at_ / 432000) as bigint) * 432000 + 3600 valid_from from e)
select valid_from, count(*) n from (select at_, max(valid_from) valid_from from (select row_number() over () r, at_ from e) left join s on valid_from <= at_ group by r, at_) group by valid_from""",
    ),
    "op_semi": (semi, "select distinct o_orderkey id from orders where o_orderkey in (select l_orderkey from lineitem)"),
    "op_anti": (anti, "select distinct o_orderkey id from orders where o_orderkey not in (select l_orderkey from lineitem)"),
    "op_union_increment": (union_increment, f"with x as ({_NB}) select i, j, sum(v) v from (select * from x union all select i, j, v * 2 from x where i % 2 = 0) group by i, j"),
    "op_except_support": (except_support, f"with x as ({_SP}) select i, j from x except all select i, j from x where v > 30"),
    "op_pivot": (pivot, "select i, " + ", ".join(f"coalesce(sum(v) filter (j = {n}), 0) {name}" for n, name in enumerate(t.EVENT_TYPES)) + f" from ({_UT}) group by i"),
    "op_json_props": (json_props, "select event_type, cast(sum(cast(json_extract_string(props, '$.k') as bigint)) as bigint) k, count(json_extract_string(props, '$.k')) n from events group by 1"),
    "op_udtf_unpack": (unpack_by_udtf, _SP),
}
