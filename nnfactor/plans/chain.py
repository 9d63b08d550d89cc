"""Planning chains of matrix products: association, schemes, shared parts, and what they cost.

Catalyst does not know that products are associative, so this is decided here,
before there is a logical plan: the order by dynamic programming over shapes
and sparsity, the scheme of each product by the shapes of its operands.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

#: Bytes of an operand that may be shared with every worker.
SHARE_LIMIT = 256 << 20
#: Bytes of an accumulator that one task may hold.
TASK_LIMIT = 64 << 20
#: Largest side of a matrix that counts as small.
SMALL_SIDE = 256
BYTES_CELL, BYTES_VALUE = 24, 8

#: Jobs of each scheme: one map pass, one shuffle round, or two.
JOBS = {"share_right": 1, "share_right_sparse": 1, "self_gram": 1, "outer_merge": 2, "cross_gram": 2, "local_merge": 1, "update": 1}


@dataclass(frozen=True)
class Operand:
    """What the planner knows of a matrix: shape, nonzeros, and the name that tells equal operands."""

    name: str
    rows: int
    cols: int
    nnz: int | None = None
    transposed_of: str | None = None

    @property
    def cells(self) -> int:
        return self.rows * self.cols if self.nnz is None else self.nnz

    @property
    def bytes(self) -> int:
        return self.cells * (BYTES_VALUE if self.nnz is None else BYTES_CELL)

    @property
    def small(self) -> bool:
        return max(self.rows, self.cols) <= SMALL_SIDE

    @property
    def t(self) -> Operand:
        return Operand(f"{self.name}'", self.cols, self.rows, self.nnz, self.name)


@dataclass(frozen=True)
class Product:
    left: str
    right: str
    out: Operand
    scheme: str
    flops: int
    shuffled: int
    shared: int

    @property
    def jobs(self) -> int:
        return JOBS[self.scheme]


@dataclass
class ChainPlan:
    products: list[Product] = field(default_factory=list)

    @property
    def jobs(self) -> int:
        return sum(p.jobs for p in self.products)

    @property
    def cost(self) -> float:
        return sum(p.flops + 10.0 * (p.shuffled + p.shared) for p in self.products)

    @property
    def text(self) -> str:
        return self.products[-1].out.name if self.products else ""

    def explain(self) -> list[tuple]:
        return [(f"{p.left} . {p.right}", p.scheme, p.jobs, p.flops, p.shuffled, p.shared) for p in self.products]


def product_size(a: Operand, b: Operand, name: str) -> Operand:
    """Shape of AB; its nonzeros are expected from the densities, and a full matrix counts as dense."""
    if a.nnz is None and b.nnz is None:
        return Operand(name, a.rows, b.cols)
    p = a.cells / max(1, a.rows * a.cols) * (b.cells / max(1, b.rows * b.cols))
    share = 1 - (1 - min(1.0, p)) ** a.cols
    return Operand(name, a.rows, b.cols, None if share > 0.5 else max(1, round(share * a.rows * b.cols)))


def scheme_for(a: Operand, b: Operand, tasks: int = 200, share_limit: int = SHARE_LIMIT, task_limit: int = TASK_LIMIT) -> tuple[str, int, int]:
    """(scheme, bytes shuffled, bytes shared) for AB.

    In this order: a matrix with itself; a small right operand; a thin factor that
    may be shared; two thin factors; an accumulator that fits a task; else merging.
    """
    out = a.rows * b.cols * BYTES_VALUE
    if a.transposed_of == b.name and b.cols <= SMALL_SIDE:
        return "self_gram", tasks * out, 0
    if b.small:
        return "share_right", 0, b.bytes
    if a.rows <= SMALL_SIDE and b.cols <= SMALL_SIDE:
        return "cross_gram", a.bytes + b.bytes + tasks * out, 0
    if a.nnz is not None and b.nnz is None and b.bytes <= share_limit:
        return "share_right_sparse", 0, b.bytes
    partial = min(a.cells * b.cols * BYTES_VALUE, tasks * out)
    if b.nnz is None and out <= task_limit:
        return "local_merge", b.bytes + partial, 0
    return "outer_merge", b.bytes + partial, 0


def multiply_plan(a: Operand, b: Operand, name: str, **limits) -> Product:
    scheme, shuffled, shared = scheme_for(a, b, **limits)
    return Product(a.name, b.name, product_size(a, b, name), scheme, 2 * a.cells * (b.cols if b.nnz is None else max(1, b.cells // max(1, b.rows))), shuffled, shared)


def plan(factors: list[Operand], **limits) -> ChainPlan:
    """The cheapest association of a chain of products."""
    n = len(factors)
    best: dict[tuple[int, int], tuple[float, ChainPlan, Operand]] = {(i, i): (0.0, ChainPlan(), factors[i]) for i in range(n)}
    for size in range(2, n + 1):
        for i in range(n - size + 1):
            j, options = i + size - 1, []
            for cut in range(i, j):
                _, left, a = best[i, cut]
                _, right, b = best[cut + 1, j]
                one = multiply_plan(a, b, f"({a.name} {b.name})", **limits)
                whole = ChainPlan([*left.products, *right.products, one])
                options.append((whole.cost, cut, whole, one.out))
            cost, _, whole, out = min(options, key=lambda o: o[:2])
            best[i, j] = (cost, whole, out)
    return best[0, n - 1][1]


def fixed_plan(tree, **limits) -> ChainPlan:
    """The plan of a given association: a tree of pairs of operands."""

    def walk(node) -> tuple[ChainPlan, Operand]:
        if isinstance(node, Operand):
            return ChainPlan(), node
        (left, a), (right, b) = walk(node[0]), walk(node[1])
        one = multiply_plan(a, b, f"({a.name} {b.name})", **limits)
        return ChainPlan([*left.products, *right.products, one]), one.out

    return walk(tree)[0]


#: Predicted steps of one cycle as (what, scheme, passes over X), by model and variant; what runs is in Fitted.steps.
CYCLES = {
    ("two_factor", "paper"): [("X'F", "outer_merge", 1), ("F'F", "self_gram", 0), ("G(F'F)", "share_right", 0), ("G", "update", 0), ("XG", "outer_merge", 1), ("G'G", "self_gram", 0), ("F(G'G)", "share_right", 0), ("F", "update", 0)],
    ("convex", "paper"): [("XW", "outer_merge", 1), ("X'(XW)", "outer_merge", 1), ("W'B", "outer_merge", 0), ("G(W'B)", "outer_merge", 0), ("G", "update", 0), ("XG", "outer_merge", 1), ("X'(XG)", "outer_merge", 1), ("G'G", "self_gram", 0), ("B(G'G)", "share_right", 0), ("W", "update", 0)],
    ("tri", "paper"): [
        ("X'F", "outer_merge", 1), ("(X'F)S", "share_right", 0), ("G'B", "cross_gram", 0), ("G(G'B)", "share_right", 0), ("G", "update", 0),
        ("XG", "outer_merge", 1), ("(XG)S'", "share_right", 0), ("F'B", "cross_gram", 0), ("F(F'B)", "share_right", 0), ("F", "update", 0),
        ("F'X", "outer_merge", 1), ("(F'X)G", "outer_merge", 0), ("F'F", "self_gram", 0), ("G'G", "self_gram", 0), ("(F'F)S", "share_right", 0), ("D(G'G)", "share_right", 0), ("S", "update", 0),
    ],
}


def _replace(steps: list, old: list[str], new: list) -> list:
    at = next(n for n, s in enumerate(steps) if s[0] == old[0])
    return [*steps[:at], *new, *steps[at + len(old) :]]


CYCLES["convex", "small"] = _replace(CYCLES["convex", "paper"], ["G(W'B)"], [("G(W'B)", "share_right", 0)])
CYCLES["convex", "gram"] = _replace(CYCLES["convex", "small"], ["W'B"], [("Y'Y", "self_gram", 0)])
CYCLES["tri", "reuse"] = _replace(CYCLES["tri", "paper"], ["F'X", "(F'X)G"], [("F'(XG)", "cross_gram", 0)])


def jobs_of(model: str, variant: str) -> tuple[int, int]:
    """Jobs and passes over X of one cycle."""
    steps = CYCLES[model, variant]
    return sum(JOBS[scheme] for _, scheme, _ in steps), sum(passes for *_, passes in steps)


def explain_examples(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Chosen and rejected associations of the chains that the models have, at the largest shapes of the experiments."""
    m, n, k = 1 << 22, 1 << 12, 8
    x, f, g, w = Operand("X", m, n, nnz=m * n >> 7), Operand("F", m, k), Operand("G", n, k), Operand("W", n, k)
    named = {
        "denominator of G, chosen": plan([g, f.t, f]),
        "denominator of G, left first": fixed_plan(((g, f.t), f)),
        "X'XW, chosen": plan([x.t, x, w]),
        "X'XW, gram first": fixed_plan(((x.t, x), w)),
        "numerator of G": plan([x.t, f]),
    }
    rows = [(what, n, *step) for what, p in named.items() for n, step in enumerate(p.explain())]
    return spark.createDataFrame(rows, "chain string, step bigint, product string, scheme string, jobs bigint, flops bigint, shuffled bigint, shared bigint")
