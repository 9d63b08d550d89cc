"""Distributed matrix products, in three schemes and their variants.

Matrices are cells (i, j, v); thin factors are rows (id, f0..f{k-1}); matrices
of k x k are one row (c0_0, c0_1, ..). All are DataFrames, so products stay one
logical plan until somebody acts on them.

share_right   (MM-1): the right operand is held by every worker; map only.
outer_merge   (MM-2): operands meet by inner id, fragments are summed by output id.
self_gram     (MM-3): a matrix with itself; multiplied map-side, only k x k sums move.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F


def parts(k: int) -> list[str]:
    return [f"f{c}" for c in range(k)]


def width(v: DataFrame) -> int:
    return len(v.columns) - 1


def inner_product(a: DataFrame, b: DataFrame) -> DataFrame:
    """Cells of AB by the definition: each cell is a row of A times a column of B (reference form)."""
    left, right = a.select("i", F.col("j").alias("t"), F.col("v").alias("x")), b.select(F.col("i").alias("t"), "j", F.col("v").alias("y"))
    return left.join(right, "t").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("v"))


def share_right(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of a thin A times a shared k x k B: no shuffle of A."""
    k = width(a)
    out = [sum((F.col(f"f{p}") * F.col(f"c{p}_{q}") for p in range(1, k)), F.col("f0") * F.col(f"c0_{q}")).alias(f"f{q}") for q in range(k)]
    return a.crossJoin(F.broadcast(b)).select("id", *out)


def products(x: DataFrame, v: DataFrame, inner: str, out: str) -> DataFrame:
    """Each cell of x times the factor row of its inner id, by output id; summed() makes the product of them."""
    cells = x.select(F.col(inner).alias("t"), F.col(out).alias("o"), "v")
    return cells.join(v, F.col("t") == v["id"]).select(F.col("o").alias("id"), *((F.col("v") * F.col(f)).alias(f) for f in parts(width(v))))


def summed(rows: DataFrame) -> DataFrame:
    return rows.groupBy("id").agg(*(F.sum(f).alias(f) for f in parts(width(rows))))


def share_right_sparse(x: DataFrame, v: DataFrame, inner: str, out: str) -> DataFrame:
    """Sparse cells times a shared thin factor; no shuffle either where x is laid out by `out`.

    The factor must be small: callers check its bytes against chain.SHARE_LIMIT.
    """
    return summed(products(x, F.broadcast(v), inner, out))


def outer_merge(x: DataFrame, v: DataFrame, inner: str, out: str, hint: str | None = None) -> DataFrame:
    """Sparse cells times a thin factor: joined by inner id, summed by output id.

    hint 'shuffle_hash' spares sorting an x that is laid out by `inner`.
    """
    return summed(products(x, v.hint(hint) if hint else v, inner, out))


def outer_merge_columns(x: DataFrame, v: DataFrame, inner: str, out: str) -> DataFrame:
    """The same product as column fragments: cells (id, c, v), one for each component."""
    k = width(v)
    joined = x.select(F.col(inner).alias("t"), F.col(out).alias("o"), F.col("v").alias("x")).join(v, F.col("t") == v["id"])
    each = joined.select("o", F.posexplode(F.array(*(F.col("x") * F.col(f) for f in parts(k)))).alias("c", "y"))
    return each.groupBy(F.col("o").alias("id"), F.col("c").cast("bigint").alias("c")).agg(F.sum("y").alias("v"))


def outer_merge_sparse(a: DataFrame, b: DataFrame) -> DataFrame:
    """Two sparse operands: columns of A meet rows of B, fragments are summed by cell."""
    return inner_product(a, b)


def cross_gram(a: DataFrame, b: DataFrame) -> DataFrame:
    """A'B of two thin factors with common ids, as one row."""
    k, l = width(a), width(b)
    right = b.select("id", *(F.col(f).alias(f"g{q}") for q, f in enumerate(parts(l))))
    return a.join(right, "id").agg(*(F.sum(F.col(f"f{p}") * F.col(f"g{q}")).alias(f"c{p}_{q}") for p in range(k) for q in range(l)))


def self_gram(a: DataFrame) -> DataFrame:
    """A'A of a thin factor, as one row; each product is summed once and used on both sides."""
    k = width(a)
    half = a.agg(*(F.sum(F.col(f"f{p}") * F.col(f"f{q}")).alias(f"h{p}_{q}") for p in range(k) for q in range(p, k)))
    return half.select(*(F.col(f"h{min(p, q)}_{max(p, q)}").alias(f"c{p}_{q}") for p in range(k) for q in range(k)))


def self_gram_sparse(x: DataFrame) -> DataFrame:
    """X'X of sparse cells (dense in the end; a rejected alternative that is kept for comparison)."""
    return inner_product(x.select(F.col("j").alias("i"), F.col("i").alias("j"), "v"), x)


def small_product(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """Product of two k x k matrices."""
    right = b.select(*(F.col(f"c{p}_{q}").alias(f"d{p}_{q}") for p in range(k) for q in range(k)))
    cell = lambda p, q: sum((F.col(f"c{p}_{t}") * F.col(f"d{t}_{q}") for t in range(1, k)), F.col(f"c{p}_0") * F.col(f"d0_{q}"))
    return a.crossJoin(F.broadcast(right)).select(*(cell(p, q).alias(f"c{p}_{q}") for p in range(k) for q in range(k)))


def small_transpose(a: DataFrame, k: int) -> DataFrame:
    return a.select(*(F.col(f"c{q}_{p}").alias(f"c{p}_{q}") for p in range(k) for q in range(k)))


def small_cells(a: DataFrame, k: int) -> DataFrame:
    """A one-row matrix as cells (p, q, v)."""
    each = F.explode(F.array(*(F.struct(F.lit(p).cast("bigint").alias("p"), F.lit(q).cast("bigint").alias("q"), F.col(f"c{p}_{q}").alias("v")) for p in range(k) for q in range(k))))
    return a.select(each.alias("s")).select("s.*")


def quotient(value, num, den, power: float, eps: float = 0.0):
    """value * (num / den) ** power with power 1 or 1/2; 0 where den is not above eps."""
    step = value * num / den if power == 1 else value * F.sqrt(num / den)
    return F.when(den > eps, step).otherwise(F.lit(0.0))


def update(v: DataFrame, num: DataFrame, small: DataFrame, power: float = 1, den_rows: DataFrame | None = None, eps: float = 0.0) -> DataFrame:
    """Multiplicative update of v by num / (rows * small), rows being v itself or den_rows.

    Ids without a numerator stay, with 0. The denominator is part of the same
    projection and never stored.
    """
    k = width(v)
    rows = v.join(num.select("id", *(F.col(f).alias(f"n{q}") for q, f in enumerate(parts(k)))), "id", "left")
    own = "f"
    if den_rows is not None:
        rows, own = rows.join(den_rows.select("id", *(F.col(f).alias(f"b{q}") for q, f in enumerate(parts(k)))), "id", "left"), "b"
    zero = lambda name: F.coalesce(F.col(name), F.lit(0.0))
    den = lambda q: sum((zero(f"{own}{p}") * F.col(f"c{p}_{q}") for p in range(1, k)), zero(f"{own}0") * F.col(f"c0_{q}"))
    rows = rows.crossJoin(F.broadcast(small))
    return rows.select("id", *(quotient(F.col(f"f{q}"), zero(f"n{q}"), den(q), power, eps).alias(f"f{q}") for q in range(k)))


def small_update(s: DataFrame, num: DataFrame, den: DataFrame, k: int, eps: float = 0.0) -> DataFrame:
    """s * sqrt(num / den), cell by cell."""
    names = [f"{p}_{q}" for p in range(k) for q in range(k)]
    rows = s.crossJoin(F.broadcast(num.select(*(F.col(f"c{n}").alias(f"n{n}") for n in names)))).crossJoin(F.broadcast(den.select(*(F.col(f"c{n}").alias(f"d{n}") for n in names))))
    return rows.select(*(quotient(F.col(f"c{n}"), F.col(f"n{n}"), F.col(f"d{n}"), 0.5, eps).alias(f"c{n}") for n in names))
