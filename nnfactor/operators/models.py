"""The three factorizations, written once over a set of product operations.

`ops` is Frames (Spark) or, for comparison, plans.sql.Script (DuckDB text), or
kernels.Blocks (Spark with NumPy kernels, for large k). Each cycle follows the
order G, then the other factors; every update uses what was updated before it.
"""

from __future__ import annotations

from typing import Any

from pyspark.sql import DataFrame, functions as F

from nnfactor.operators import multiply as mm
from nnfactor.session import checkpoint

#: Fixed values of the start: (id * a + component * b) mod 17 + 1, for each factor.
START = {"F": (7, 5), "G": (11, 3), "W": (13, 7), "S": (5, 3)}


def start_cell(name: str, i: int, c: int) -> float:
    a, b = START[name]
    return float((i * a + c * b) % 17 + 1)


class Frames:
    """Operations on DataFrames.

    `share` names the passes over X whose factor is shared instead of merged. With
    `cut` everything that a cycle uses more than once is checkpointed; without,
    the whole cycle is one lazy plan, which pays for a single update only.
    """

    def __init__(self, k: int, share: tuple[str, ...] = (), hint: str | None = None, cut: bool = False):
        self.k, self.share, self.hint, self.cut = k, share, hint, cut

    def start(self, name: str, ids: DataFrame) -> DataFrame:
        a, b = START[name]
        return ids.select("id", *(((F.col("id") * a + c * b) % 17 + 1).cast("double").alias(f"f{c}") for c in range(self.k)))

    def small(self, name: str, like: DataFrame) -> DataFrame:
        cells = [F.lit(start_cell(name, p, q)).alias(f"c{p}_{q}") for p in range(self.k) for q in range(self.k)]
        return like.sparkSession.range(1).select(*cells)

    def merge(self, x: DataFrame, v: DataFrame, inner: str, out: str, tag: str = "", share: bool = False) -> DataFrame:
        return self.total(self.pair(x, v, inner, out, share or tag in self.share))

    def pair(self, x: DataFrame, v: DataFrame, inner: str, out: str, share: bool = False) -> DataFrame:
        """What total() sums to the product of x and v; `share` holds v in every task."""
        return mm.products(x, F.broadcast(v) if share else v.hint(self.hint) if self.hint else v, inner, out)

    def total(self, pairs: DataFrame) -> DataFrame:
        return mm.summed(pairs)

    def gram(self, v):
        return mm.self_gram(v)

    def merge_small(self, v, small):
        """Rows of v times a k x k matrix by merging: cells of v meet the matrix's rows by component, fragments are summed by id."""
        cells = v.select("id", F.posexplode(F.array(*mm.parts(self.k))).alias("p", "x"))
        rows = mm.small_cells(small, self.k).groupBy("p").agg(*(F.sum(F.when(F.col("q") == q, F.col("v"))).alias(f"f{q}") for q in range(self.k)))
        return cells.join(rows, "p").groupBy("id").agg(*(F.sum(F.col("x") * F.col(f)).alias(f) for f in mm.parts(self.k)))

    def cross(self, a, b):
        return mm.cross_gram(a, b)

    def right(self, v, small):
        return mm.share_right(v, small)

    def update(self, v, num, small, power=1, den_rows=None):
        return mm.update(v, num, small, power, den_rows)

    def small_product(self, a, b):
        return mm.small_product(a, b, self.k)

    def small_transpose(self, a):
        return mm.small_transpose(a, self.k)

    def small_update(self, s, num, den):
        return mm.small_update(s, num, den, self.k)

    def square(self, x):
        return x.agg(F.sum(F.col("v") * F.col("v")).alias("s"))

    def dot(self, a, b):
        """Sum of the products of two factors, cell by cell."""
        right = b.select("id", *(F.col(f).alias(f"g{c}") for c, f in enumerate(mm.parts(self.k))))
        each = sum((F.col(f"f{c}") * F.col(f"g{c}") for c in range(1, self.k)), F.col("f0") * F.col("g0"))
        return a.join(right, "id").agg(F.sum(each).alias("s"))

    def small_dot(self, a, b):
        names = [f"{p}_{q}" for p in range(self.k) for q in range(self.k)]
        right = b.select(*(F.col(f"c{n}").alias(f"d{n}") for n in names))
        each = sum((F.col(f"c{n}") * F.col(f"d{n}") for n in names[1:]), F.col("c0_0") * F.col("d0_0"))
        return a.crossJoin(F.broadcast(right)).select(each.alias("s"))

    def trace(self, a):
        return a.select(sum((F.col(f"c{p}_{p}") for p in range(1, self.k)), F.col("c0_0")).alias("s"))

    def identity(self, like: DataFrame) -> DataFrame:
        return like.sparkSession.range(1).select(*(F.lit(float(p == q)).alias(f"c{p}_{q}") for p in range(self.k) for q in range(self.k)))

    def read(self, scalar: DataFrame) -> float:
        return float(scalar.first().s or 0.0)

    def error(self, square, dot, small):
        """square - 2 dot + small, and its share of square, as one row."""
        rows = square.select(F.col("s").alias("x")).crossJoin(dot.select(F.col("s").alias("y"))).crossJoin(small.select(F.col("s").alias("z")))
        return rows.select((F.col("x") - 2 * F.col("y") + F.col("z")).alias("objective"), ((F.col("x") - 2 * F.col("y") + F.col("z")) / F.col("x")).alias("rel"))

    def keep(self, v):
        """Called on what is used more than once in a cycle."""
        return checkpoint(v) if self.cut else v


def two_factor_g(ops, x, f, g):
    """G from X'F and G(F'F)."""
    return ops.update(g, ops.merge(x, f, "i", "j", "XtF"), ops.gram(f))


def two_factor_f(ops, x, f, g):
    """F from XG and F(G'G): the same code with the roles of rows and columns exchanged."""
    return ops.update(f, ops.merge(x, g, "j", "i", "XG"), ops.gram(g))


def two_factor_cycle(ops, x, state: dict[str, Any]) -> dict[str, Any]:
    g = ops.keep(two_factor_g(ops, x, state["F"], state["G"]))
    return {"F": ops.keep(two_factor_f(ops, x, state["F"], g)), "G": g}


def convex_basis(ops, x, w):
    """Y = XW."""
    return ops.merge(x, w, "j", "i", "XW")


def convex_shared(ops, x, y):
    """B = X'Y, which both updates use."""
    return ops.merge(x, y, "i", "j", "XtY")


def convex_g(ops, g, w, y, b, variant: str = "gram"):
    """G from B and G(W'B).

    `gram` gets W'B as Y'Y, `small` as a product of W and B; `paper` forms G(W'B)
    by merging too, with W'B as cells that meet the columns of G.
    """
    if variant == "paper":
        return ops.update(g, b, ops.identity(g), 0.5, den_rows=ops.merge_small(g, ops.cross(w, b)))
    return ops.update(g, b, ops.gram(y) if variant == "gram" else ops.cross(w, b), 0.5)


def convex_w(ops, x, g, w, b):
    """W from X'(XG) and B(G'G)."""
    xg = ops.keep(ops.merge(x, g, "j", "i", "XG"))
    return ops.update(w, ops.merge(x, xg, "i", "j", "XtXG"), ops.gram(g), 0.5, den_rows=b)


def convex_cycle(ops, x, state, variant: str = "gram"):
    y = ops.keep(convex_basis(ops, x, state["W"]))
    b = ops.keep(convex_shared(ops, x, y))
    g = ops.keep(convex_g(ops, state["G"], state["W"], y, b, variant))
    return {"G": g, "W": ops.keep(convex_w(ops, x, g, state["W"], b))}


def tri_g(ops, x, f, g, s):
    """G from B = (X'F)S and G(G'B)."""
    b = ops.keep(ops.right(ops.merge(x, f, "i", "j", "XtF"), s))
    return ops.update(g, b, ops.cross(g, b), 0.5)


def tri_f(ops, x, f, g, s):
    """F from B = (XG)S' and F(F'B); also XG, which the update of S can use again."""
    xg = ops.keep(ops.merge(x, g, "j", "i", "XG"))
    b = ops.keep(ops.right(xg, ops.small_transpose(s)))
    return ops.update(f, b, ops.cross(f, b), 0.5), xg


def tri_s(ops, x, f, g, s, xg=None):
    """S from F'XG and (F'F)S(G'G); F'XG as F'(XG) if XG is at hand, else as (F'X)G with another pass."""
    num = ops.cross(f, xg) if xg is not None else ops.cross(ops.merge(x, f, "i", "j", "FtX"), g)
    den = ops.small_product(ops.small_product(ops.gram(f), s), ops.gram(g))
    return ops.small_update(s, num, den)


def tri_cycle(ops, x, state, variant: str = "reuse"):
    g = ops.keep(tri_g(ops, x, state["F"], state["G"], state["S"]))
    f, xg = tri_f(ops, x, state["F"], g, state["S"])
    f = ops.keep(f)
    return {"F": f, "G": g, "S": ops.keep(tri_s(ops, x, f, g, state["S"], xg if variant == "reuse" else None))}


def two_factor_error(ops, x, state):
    """Squared error from X'F, F'F and G'G; X - FG' is never formed."""
    f, g = state["F"], state["G"]
    return ops.error(ops.square(x), ops.dot(ops.merge(x, f, "i", "j", "XtF"), g), ops.small_dot(ops.gram(f), ops.gram(g)))


def convex_error(ops, x, state):
    y = ops.keep(convex_basis(ops, x, state["W"]))
    return ops.error(ops.square(x), ops.dot(convex_shared(ops, x, y), state["G"]), ops.small_dot(ops.gram(y), ops.gram(state["G"])))


def tri_error(ops, x, state):
    f, g, s = state["F"], state["G"], state["S"]
    middle = ops.small_product(ops.small_product(ops.small_transpose(s), ops.gram(f)), s)
    return ops.error(ops.square(x), ops.dot(ops.right(ops.merge(x, f, "i", "j", "XtF"), s), g), ops.small_dot(middle, ops.gram(g)))


ERRORS = {"two_factor": two_factor_error, "convex": convex_error, "tri": tri_error}
CYCLES = {"two_factor": two_factor_cycle, "convex": convex_cycle, "tri": tri_cycle}


def start_state(ops, model: str, rows, cols) -> dict[str, Any]:
    if model == "two_factor":
        return {"F": ops.start("F", rows), "G": ops.start("G", cols)}
    if model == "convex":
        return {"G": ops.start("G", cols), "W": ops.start("W", cols)}
    return {"F": ops.start("F", rows), "G": ops.start("G", cols), "S": ops.small("S", rows)}
