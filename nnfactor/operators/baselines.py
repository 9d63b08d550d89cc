"""What the chosen plans are compared with: rejected associations, single-scheme plans, direct rules, public Spark parts."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.operators import models, multiply as mm
from nnfactor.plans import chain
from nnfactor.sources import tables as t

#: Rows of G and of F whose cells one task forms at a time, and those of them that it holds at once (half a megabyte).
SIDE, TILE = 32_768, (64, 1_024)
#: Tasks that blocks are dealt to at most; a task takes its blocks one by one.
MOST_TASKS = 10_000


def faults(cells: DataFrame) -> DataFrame:
    """Counts of what is wrong in a matrix: nulls, negative or infinite values, repeated cells (one row)."""
    repeated = cells.groupBy("i", "j").count().where("count > 1").agg(F.count("*").alias("repeated"))
    count = lambda where: F.count(F.when(F.expr(where), 1))
    seen = cells.agg(F.count("*").alias("cells"), count("v is null or i is null or j is null").alias("nulls"), count("v < 0").alias("negative"), count("isnan(v) or abs(v) = double('Infinity')").alias("not_finite"))
    return seen.crossJoin(repeated)


def validate(cells: DataFrame, policy: str = "error") -> DataFrame:
    """Cells fit for a factorization.

    Nulls, values that are not finite and repeated cells are errors. So are negative
    values, unless the policy clips them to 0, makes them absolute, or splits them
    into columns of their own (2j and 2j + 1).
    """
    found = faults(cells).first()
    if found.nulls or found.not_finite or found.repeated or (found.negative and policy == "error"):
        raise ValueError(f"not a nonnegative matrix with unique cells: {found.asDict()}")
    if policy == "abs":
        return cells.withColumn("v", F.abs("v")).where("v > 0")
    if policy == "split":
        return cells.where("v <> 0").select("i", (2 * F.col("j") + F.when(F.col("v") > 0, 0).otherwise(1)).alias("j"), F.abs("v").alias("v"))
    return cells.where("v > 0")


def _dense(g: DataFrame, f: DataFrame) -> DataFrame:
    """All cells (id of g, id of f) of GF': quadratic, for comparison on small factors only."""
    k = mm.width(g)
    right = f.select(F.col("id").alias("t"), *(F.col(p).alias(f"h{c}") for c, p in enumerate(mm.parts(k))))
    y = sum((F.col(f"f{c}") * F.col(f"h{c}") for c in range(1, k)), F.col("f0") * F.col("h0"))
    return g.crossJoin(right).select("id", "t", y.alias("y"))


def denominator_left_first(f: DataFrame, g: DataFrame) -> DataFrame:
    """(GF')F: forms all cells of GF' first.

    Rows of G and F meet in blocks. Cells are multiplied by F where they are formed
    and are neither rows nor kept; what moves are the blocks' rows and sums. Rows of
    F with a null are left out, those of G give null, and all do if F has no rows.
    """
    names = mm.parts(mm.width(g))
    f = f.where(" and ".join(f"{c} is not null" for c in f.columns))
    n, m = (max(1, -(-v.count() // SIDE)) for v in (g, f))
    own = lambda of: F.pmod(F.xxhash64("id"), F.lit(of)).cast("int")
    every = lambda of: F.explode(F.sequence(F.lit(0), F.lit(of - 1)))
    dealt = lambda v, p, q: v.select("id", *names, p.alias("p"), q.alias("q")).repartition(min(n * m, MOST_TASKS), "p", "q").groupBy("p", "q")

    def sums(left: pa.Table, right: pa.Table) -> pa.Table:
        a, b = (np.column_stack([x[c].to_numpy() for c in names]) for x in (left, right))
        out, across = np.zeros_like(a), np.ascontiguousarray(b.T)
        for s in range(0, len(a), TILE[0]):
            for u in range(0, len(b), TILE[1]):
                out[s : s + TILE[0]] += (a[s : s + TILE[0]] @ across[:, u : u + TILE[1]]) @ b[u : u + TILE[1]]
        lost = np.any([x.is_null().to_numpy() for x in left.select(names).columns], axis=0) | (len(b) == 0)
        return pa.table({"id": left["id"]} | {c: pa.array(out[:, i], mask=lost) for i, c in enumerate(names)})

    schema = ", ".join(f"{c} {kind}" for c, kind in g.select("id", *names).dtypes)
    return mm.summed(dealt(g, own(n), every(m)).cogroup(dealt(f, every(n), own(m))).applyInArrow(sums, schema))


def convex_gram_first(x: DataFrame, w: DataFrame) -> DataFrame:
    """(X'X)W: forms the dense X'X first."""
    return mm.outer_merge(mm.self_gram_sparse(x), w, "j", "i")


def squared_error_dense(x: DataFrame, f: DataFrame, g: DataFrame) -> DataFrame:
    """Objective and its share of the square of X, over all m * n cells (for tiny matrices)."""
    every = _dense(f, g).select(F.col("id").alias("i"), F.col("t").alias("j"), "y").join(x, ["i", "j"], "left")
    v = F.coalesce("v", F.lit(0.0))
    return every.agg(F.sum((v - F.col("y")) * (v - F.col("y"))).alias("objective"), F.sum(v * v).alias("s")).select("objective", (F.col("objective") / F.col("s")).alias("rel"))


def all_outer_merge_g(ops, x, f, g):
    """G with every product by the merging scheme: F'F as a product of two factors that are joined."""
    return ops.update(g, ops.merge(x, f, "i", "j"), ops.cross(f, f))


def all_share_g(spark: SparkSession, sf_dir: str, k: int, limit: int = chain.SHARE_LIMIT) -> DataFrame:
    """G with every right operand shared, refused where an operand is over the limit."""
    m = t.MATRICES["supp_part"]
    x, ops = m.build(spark, sf_dir), models.Frames(k, share=("XtF",))
    f, g = ops.start("F", m.rows(spark, sf_dir)), ops.start("G", m.cols(spark, sf_dir))
    if (size := f.count() * 8 * (k + 1)) > limit:
        raise ValueError(f"a shared operand of {size} bytes is over the limit of {limit}")
    return _rounded(models.two_factor_g(ops, x, f, g))


def _rounded(v: DataFrame) -> DataFrame:
    return v.select("id", *(F.round(p, 6).alias(p) for p in mm.parts(mm.width(v))))


def direct_rule_g(spark: SparkSession, sf_dir: str, k: int) -> DataFrame:
    """The update of G as one statement made for this rule alone, without layouts, schemes or shared parts."""
    m = t.MATRICES["supp_part"]
    ops = models.Frames(k)
    f, g = ops.start("F", m.rows(spark, sf_dir)), ops.start("G", m.cols(spark, sf_dir))
    num = ", ".join(f"sum(x.v * f.f{c}) n{c}" for c in range(k))
    gram = ", ".join(f"sum(f{p} * f{q}) c{p}_{q}" for p in range(k) for q in range(k))
    den = [" + ".join(f"g.f{p} * c{p}_{q}" for p in range(k)) for q in range(k)]
    out = ", ".join(f"round(if({d} > 0, g.f{q} * coalesce(n{q}, 0) / ({d}), 0), 6) f{q}" for q, d in enumerate(den))
    return spark.sql(f"select g.id, {out} from {{g}} g left join (select x.j, {num} from {{x}} x join {{f}} f on x.i = f.id group by x.j) n on g.id = n.j cross join (select {gram} from {{f}}) s", g=g, f=f, x=m.build(spark, sf_dir))


def relayout_each_cycle(spark: SparkSession, sf_dir: str, k: int, n: int) -> DataFrame:
    """Cycles that lay X out by column anew each time instead of once."""
    m, ops = t.MATRICES["supp_part"], models.Frames(k)
    x = m.build(spark, sf_dir)
    state = models.start_state(ops, "two_factor", m.rows(spark, sf_dir), m.cols(spark, sf_dir))
    for _ in range(n):
        g = models.two_factor_g(ops, x.repartition("i"), state["F"], state["G"])
        state = {"F": models.two_factor_f(ops, x.repartition("j"), state["F"], g), "G": g}
    return _rounded(state["G"])


def convex_without_sharing(ops, x, rows, cols):
    """W of one convex cycle with X'XW computed anew wherever it stands."""
    g, w = ops.start("G", cols), ops.start("W", cols)
    b = lambda: models.convex_shared(ops, x, models.convex_basis(ops, x, w))
    g = ops.update(g, b(), ops.cross(w, b()), 0.5)
    return models.convex_w(ops, x, g, w, b())


def numpy_reference(x: np.ndarray, k: int, model: str, cycles: int, ids: tuple[list[int], list[int]] | None = None) -> dict[str, np.ndarray]:
    """The same cycles on one machine, for tests."""
    m, n = x.shape
    rows, cols = ids or (list(range(m)), list(range(n)))
    start = lambda name, which: np.array([[models.start_cell(name, i, c) for c in range(k)] for i in which])
    f, g, w, s = start("F", rows), start("G", cols), start("W", cols), start("S", range(k))

    def step(v, num, den, power):
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(den > 0, v * (num / den) ** power, 0.0)

    for _ in range(cycles):
        if model == "two_factor":
            g = step(g, x.T @ f, g @ (f.T @ f), 1)
            f = step(f, x @ g, f @ (g.T @ g), 1)
        elif model == "convex":
            b = x.T @ (x @ w)
            g = step(g, b, g @ (w.T @ b), 0.5)
            w = step(w, x.T @ (x @ g), b @ (g.T @ g), 0.5)
        else:
            b = x.T @ f @ s
            g = step(g, b, g @ (g.T @ b), 0.5)
            b = x @ g @ s.T
            f = step(f, b, f @ (f.T @ b), 0.5)
            s = step(s, f.T @ x @ g, (f.T @ f) @ s @ (g.T @ g), 0.5)
    return {"F": f, "G": g, "W": w, "S": s}


def builtin_gram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The gram matrix of the start of G by Spark's distributed row matrix, as cells."""
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.linalg.distributed import RowMatrix

    g = models.Frames(2).start("G", t.MATRICES["supp_part"].cols(spark, sf_dir))
    gram = RowMatrix(g.select("f0", "f1").rdd.map(lambda r: Vectors.dense(r.f0, r.f1))).computeGramianMatrix().toArray()
    return spark.createDataFrame([(p, q, float(gram[p, q])) for p in range(2) for q in range(2)], "p bigint, q bigint, v double")


def builtin_als(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Row factors by Spark's nonnegative alternating least squares, as a comparator."""
    from pyspark.ml.recommendation import ALS

    x = t.cust_part(spark, sf_dir).select(F.col("i").cast("int"), F.col("j").cast("int"), F.col("v").cast("float"))
    return ALS(rank=4, maxIter=3, nonnegative=True, seed=7, userCol="i", itemCol="j", ratingCol="v").fit(x).userFactors


def builtin_kmeans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clusters of the embeddings by k-means, as a comparator for cluster readings."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = t.read(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), array_to_vector(F.col("embedding").cast("array<double>")).alias("features"))
    return KMeans(k=10, seed=7, maxIter=10).fit(rows).transform(rows).select("id", F.col("prediction").alias("cluster"))
