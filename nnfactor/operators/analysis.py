"""Reading factors: clusters, top words, purity, information shared, divergence, folding in new rows.

Factors may have a column for each component (id, f0, f1, ..) or one array (id, f).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from nnfactor.operators import multiply as mm


def is_array(v: DataFrame) -> bool:
    return v.columns == ["id", "f"]


def as_array(v: DataFrame, name: str = "f") -> DataFrame:
    """id and one array of all components."""
    return v.select("id", (F.col("f") if is_array(v) else F.array(*mm.parts(mm.width(v)))).alias(name))


def _dot(a: str, b: str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def _sums(v: DataFrame, name: str) -> DataFrame:
    """Sums of the components as one row with one array; partial sums are a number for each component and task."""
    each = as_array(v).select(F.posexplode("f").alias("c", "x")).groupBy("c").agg(F.sum("x").alias("x"))
    return each.agg(F.transform(F.array_sort(F.collect_list(F.struct("c", "x"))), lambda s: s["x"]).alias(name))


def assign(v: DataFrame) -> DataFrame:
    """id and number of each factor row's largest component, ties to the smaller number."""
    if is_array(v):
        places = F.transform("f", lambda x: F.round(x, 6))
        return v.select("id", (F.array_position(places, F.array_max(places)) - 1).cast("bigint").alias("cluster"))
    k = mm.width(v)
    top = F.greatest(*(F.round(f, 6) for f in mm.parts(k))) if k > 1 else F.round("f0", 6)
    out = F.lit(k - 1)
    for c in range(k - 2, -1, -1):
        out = F.when(F.round(f"f{c}", 6) == top, F.lit(c)).otherwise(out)
    return v.select("id", out.cast("bigint").alias("cluster"))


def top_ids(v: DataFrame, n: int) -> DataFrame:
    """component, rank, id of the n heaviest ids of each component, ties to the smaller id.

    Each component's heaviest are kept by hash part before they are ranked together.
    """
    each = as_array(v).select("id", F.posexplode(F.transform("f", lambda x: F.round(x, 6))).alias("component", "weight"))
    order = [F.desc("weight"), "id"]
    some = each.withColumn("rank", F.row_number().over(W.partitionBy("component", F.pmod(F.hash("id"), F.lit(32))).orderBy(*order))).where(F.col("rank") <= n)
    best = some.withColumn("rank", F.row_number().over(W.partitionBy("component").orderBy(*order))).where(F.col("rank") <= n)
    return best.select(F.col("component").cast("bigint").alias("component"), F.col("rank").cast("bigint").alias("rank"), "id")


def purity(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """n and the share of rows whose class is the most frequent of their cluster; truth has id and label."""
    counts = clusters.join(truth, "id").groupBy("cluster", "label").agg(F.count("*").alias("n"))
    return counts.groupBy("cluster").agg(F.sum("n").alias("n"), F.max("n").alias("most")).agg(F.sum("n").alias("n"), (F.sum("most") / F.sum("n")).alias("purity"))


def shared_information(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """n and nmi: mutual information of cluster and label over the mean of their entropies (0 if both are constant)."""
    counts = clusters.join(truth, "id").groupBy("cluster", "label").agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n").alias("t"))
    entropy = lambda c: counts.groupBy(c).agg(F.sum("n").alias("n")).crossJoin(F.broadcast(total)).agg(F.sum(-F.col("n") / F.col("t") * F.ln(F.col("n") / F.col("t"))).alias("h"))
    both = counts.crossJoin(F.broadcast(total)).agg(F.sum(-F.col("n") / F.col("t") * F.ln(F.col("n") / F.col("t"))).alias("hj"), F.sum("n").alias("n"))
    every = both.crossJoin(entropy("cluster").withColumnRenamed("h", "hc")).crossJoin(entropy("label").withColumnRenamed("h", "hl"))
    mean = (F.col("hc") + F.col("hl")) / 2
    return every.select("n", F.when(mean > 0, (F.col("hc") + F.col("hl") - F.col("hj")) / mean).otherwise(0.0).alias("nmi"))


def i_divergence(x: DataFrame, f: DataFrame, g: DataFrame) -> DataFrame:
    """Sum of x ln(x / y) - x over the cells of X plus the sum of all cells of FG', per sum of X (one row).

    The last sum is a product of component sums, so only cells of X are visited.
    """
    cells = x.join(as_array(f, "a").withColumnRenamed("id", "i"), "i").join(as_array(g, "b").withColumnRenamed("id", "j"), "j").select("v", _dot("a", "b").alias("y"))
    cells = cells.agg(F.sum(F.col("v") * F.ln(F.col("v") / F.col("y")) - F.col("v")).alias("d"), F.sum("v").alias("total"))
    sums = _sums(f, "a").crossJoin(_sums(g, "b"))
    return cells.crossJoin(sums).select(((F.col("d") + _dot("a", "b")) / F.col("total")).alias("divergence"))


def fold_in(ops, x, rows, g, steps: int):
    """Factor rows of new rows of X for a fixed G: `steps` updates, no other row is touched."""
    f, num, small = ops.start("F", rows), ops.keep(ops.merge(x, g, "j", "i", "XG")), ops.gram(g)
    for _ in range(steps):
        f = ops.update(f, num, small)
    return f


def normalise(f: DataFrame, g: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The same product with component sums of F equal to one, as arrays."""
    sums = F.broadcast(_sums(f, "s"))
    down = F.zip_with("f", "s", lambda x, y: F.when(y > 0, x / y).otherwise(0.0))
    return as_array(f).crossJoin(sums).select("id", down.alias("f")), as_array(g).crossJoin(sums).select("id", F.zip_with("f", "s", lambda x, y: x * y).alias("f"))


def reconstruct(pairs: DataFrame, f: DataFrame, g: DataFrame) -> DataFrame:
    """Cells (i, j, v) of FG' at the given (i, j)."""
    both = pairs.join(as_array(f, "a").withColumnRenamed("id", "i"), "i").join(as_array(g, "b").withColumnRenamed("id", "j"), "j")
    return both.select("i", "j", _dot("a", "b").alias("v"))


def compare(f: DataFrame, g: DataFrame) -> DataFrame:
    """Ids that either of two factors has, with the largest difference of a component; an id that one lacks counts as 0 there."""
    both = as_array(f, "a").join(as_array(g, "b"), "id", "full")
    size = F.greatest(F.size("a"), F.size("b"))
    fill = lambda c: F.coalesce(c, F.array_repeat(F.lit(0.0), size.cast("int")))
    return both.select("id", F.array_max(F.zip_with(fill("a"), fill("b"), lambda x, y: F.abs(x - y))).alias("gap"))
