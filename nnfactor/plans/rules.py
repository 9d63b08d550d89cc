"""Models as multiplicative rules, planned and run product by product.

A rule updates one factor by the quotient of two chains of matrices. Chains are
written as words: X is the data, a prime transposes. Every chain is associated
by cost, where what this cycle has computed already (or its transpose) costs
nothing; so products that several chains have in common are found and shared
without being named. Each product then runs by the scheme that fits its
operands. A user's own rules run the same way.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any, NamedTuple

from pyspark.sql import DataFrame

from nnfactor.plans import chain
from nnfactor.session import discard

Words = tuple[str, ...]

#: What starting a job costs, in multiply-adds; on small inputs the number of jobs decides.
JOB_START = 5e7


@dataclass(frozen=True)
class Rule:
    """target <- target * (num / den) ** power, cell by cell; power is 1 or 1/2."""

    target: str
    num: str
    den: str
    power: float = 1


@dataclass(frozen=True)
class Model:
    """Rules in the order of their updates; shapes of the factors; X is near left * right'."""

    rules: tuple[Rule, ...]
    shapes: dict[str, str]  # "mk", "nk" or "kk"
    left: str
    right: str


MODELS = {
    "two_factor": Model((Rule("G", "X' F", "G F' F"), Rule("F", "X G", "F G' G")), {"F": "mk", "G": "nk"}, "F", "G"),
    "convex": Model((Rule("G", "X' X W", "G W' X' X W", 0.5), Rule("W", "X' X G", "X' X W G' G", 0.5)), {"G": "nk", "W": "nk"}, "X W", "G"),
    "tri": Model((Rule("G", "X' F S", "G G' X' F S", 0.5), Rule("F", "X G S'", "F F' X G S'", 0.5), Rule("S", "F' X G", "F' F S G' G", 0.5)), {"F": "mk", "G": "nk", "S": "kk"}, "F S", "G"),
    "orthogonal": Model((Rule("G", "X' F", "G G' X' F", 0.5), Rule("F", "X G", "F G' G")), {"F": "mk", "G": "nk"}, "F", "G"),
}


def words(text: str) -> Words:
    return tuple(text.split())


def flip(seq: Words) -> Words:
    return tuple(s[:-1] if s.endswith("'") else f"{s}'" for s in reversed(seq))


def _inside(part: Words, whole: Words) -> int:
    return sum(whole[i : i + len(part)] == part for i in range(len(whole) - len(part) + 1))


class Value(NamedTuple):
    """A product's data; `turned` says that the product is its transpose."""

    data: Any
    turned: bool


@dataclass
class Step:
    """One product or update as it was run."""

    text: str
    scheme: str
    passes: int

    @property
    def jobs(self) -> int:
        return chain.JOBS[self.scheme]


@dataclass
class Sizes:
    m: int
    n: int
    k: int
    nnz: int


@dataclass
class Run:
    """Cycles of a model over product operations (operators.models.Frames, plans.kernels.Blocks)."""

    ops: Any
    x: Any
    state: dict[str, Any]
    model: Model
    sizes: Sizes
    share_limit: int = chain.SHARE_LIMIT
    checks: bool = False  # errors will be asked for, so what they need is kept
    log: list[Step] = field(default_factory=list)
    known: dict[Words, Value] = field(default_factory=dict)

    def __post_init__(self):
        self._fresh = set(self.state)  # what was given is not ours to delete
        self._chains = [words(c) for r in self.model.rules for c in (r.num, r.den)]
        if self.checks:
            left, right = words(self.model.left), words(self.model.right)
            self._chains += [flip(left) + ("X", *right), flip(left) + left, flip(right) + right]

    # --- planning ---------------------------------------------------------------------------------------------------

    def shape(self, seq: Words) -> str:
        side = lambda s: ("mn" if s[0] == "X" else self.model.shapes[s.rstrip("'")])[:: -1 if s.endswith("'") else 1]
        return side(seq[0])[0] + side(seq[-1])[1]

    def operand(self, seq: Words) -> chain.Operand:
        size = {"m": self.sizes.m, "n": self.sizes.n, "k": self.sizes.k}
        rows, cols = (size[c] for c in self.shape(seq))
        name, turned = " ".join(seq), " ".join(flip(seq))
        return chain.Operand(name, rows, cols, self.sizes.nnz if seq in (("X",), ("X'",)) else None, turned)

    def _sparse(self, seq: Words) -> bool:
        return seq[0][0] == "X" and len(seq) == 1

    def expressible(self, a: Words, b: Words) -> bool:
        """Whether AB stays thin or small."""
        whole = self.shape(a)[0] + self.shape(b)[1]
        return "k" in whole and not (self._sparse(a) and self._sparse(b))

    def scheme(self, a: Words, b: Words) -> str:
        """How AB is run."""
        if self._sparse(b):
            return self.scheme(flip(b), flip(a))
        if self._sparse(a):
            found = chain.scheme_for(self.operand(a), self.operand(b), share_limit=self.share_limit)[0]
            return found if found == "share_right_sparse" else "outer_merge"
        if "kk" in (self.shape(a), self.shape(b)):
            return "share_right"
        return "self_gram" if a == flip(b) else "cross_gram"

    def cost(self, a: Words, b: Words) -> float:
        """Multiply-adds, bytes moved and jobs of AB."""
        x, y, scheme = self.operand(a), self.operand(b), self.scheme(a, b)
        flops = 2 * (x.cells * y.cols if x.nnz is not None else x.rows * y.cells if y.nnz is not None else x.rows * x.cols * y.cols)
        thin = y if self._sparse(a) else x
        out = x.rows * y.cols * chain.BYTES_VALUE
        moved = {"outer_merge": thin.bytes + out, "share_right_sparse": thin.bytes, "cross_gram": x.bytes + y.bytes}.get(scheme, 0)
        return flops + 10.0 * moved + JOB_START * chain.JOBS[scheme]

    def uses(self, seq: Words) -> int:
        """How often the model's chains have this product or its transpose."""
        turned = flip(seq)
        return sum(_inside(seq, c) + _inside(turned, c) for c in self._chains)

    def plan(self, seq: Words, fused: bool = False) -> tuple[float, int]:
        """Cost of a chain and where its last product cuts it; 0 for what is known.

        With `fused` the last product is of rows and a small matrix, which an update does by itself.
        """
        n, best = len(seq), {}
        for size in range(1, n + 1):
            for i in range(n - size + 1):
                part = seq[i : i + size]
                whole = size == n and fused
                if size == 1 or (not whole and (part in self.known or flip(part) in self.known)):
                    best[i, i + size] = (0.0, 0)
                    continue
                options = []
                for cut in range(1, size):
                    a, b = part[:cut], part[cut:]
                    if (i, i + cut) not in best or (i + cut, i + size) not in best or not self.expressible(a, b):
                        continue
                    if whole and self.shape(b) != "kk":
                        continue
                    # a pass over X is shared by all chains that can use its product
                    cost = self.cost(a, b) / (max(1, self.uses(part)) if self._sparse(a) or self._sparse(b) else 1)
                    before = best[i, i + cut][0] + (0.0 if a == flip(b) else best[i + cut, i + size][0])  # a transpose is had for nothing
                    options.append((before + (0.0 if whole else cost), cut))
                if options:
                    best[i, i + size] = min(options)
        return best.get((0, n), (float("inf"), -1))

    # --- running ----------------------------------------------------------------------------------------------------

    def value(self, seq: Words) -> Value:
        if seq in self.known:
            return self.known[seq]
        if (turned := flip(seq)) in self.known:
            found = self.known[turned]
            return Value(found.data, not found.turned)
        if len(seq) == 1:
            name = seq[0].rstrip("'")
            return Value(self.x if name == "X" else self.state[name], seq[0].endswith("'"))
        cost, cut = self.plan(seq)
        if cut < 1:
            raise ValueError(f"no order of {' '.join(seq)} keeps every product thin")
        out = self.product(seq[:cut], seq[cut:])
        if self.uses(seq) > 1:
            out = Value(self.ops.keep(out.data), out.turned)
        self.known[seq] = out
        return out

    def small(self, seq: Words):
        found = self.value(seq)
        return self.ops.small_transpose(found.data) if found.turned else found.data

    def product(self, a: Words, b: Words) -> Value:
        ops, shapes, done = self.ops, (self.shape(a), self.shape(b)), " ".join(a) + " . " + " ".join(b)
        if self._sparse(b):  # (AX) is (X'A')'
            found = self.product(flip(b), flip(a))
            return Value(found.data, not found.turned)
        if self._sparse(a):
            thin = self.value(b)
            inner, out = ("i", "j") if a[0].endswith("'") else ("j", "i")
            scheme = self.scheme(a, b)
            self.log.append(Step(done, scheme, 1))
            return Value(ops.merge(self.x, thin.data, inner, out, share=scheme == "share_right_sparse"), False)
        scheme = self.scheme(a, b)
        self.log.append(Step(done, scheme, 0))
        if scheme == "self_gram":
            return Value(ops.gram(self.value(b).data), False)
        if scheme == "cross_gram":
            return Value(ops.cross(self.value(a).data, self.value(b).data), False)
        if shapes == ("kk", "kk"):
            return Value(ops.small_product(self.small(a), self.small(b)), False)
        if shapes[1] == "kk":
            return Value(ops.right(self.value(a).data, self.small(b)), False)
        return Value(ops.right(self.value(b).data, self.small(flip(a))), True)

    def update(self, rule: Rule) -> None:
        ops, old = self.ops, self.state[rule.target]
        num, den = words(rule.num), words(rule.den)
        if self.model.shapes[rule.target] == "kk":
            new = ops.small_update(old, self.small(num), self.small(den))
        else:
            top = self.value(num).data
            cut = self.plan(den, fused=True)[1]
            if cut > 0:
                rows, small = den[:cut], self.small(den[cut:])
                self.log.append(Step(f"{' '.join(rows)} . {' '.join(den[cut:])}", "share_right", 0))
                bottom = None if rows == (rule.target,) else self.value(rows).data
            else:
                small, bottom = ops.identity(old), self.value(den).data
            new = ops.update(old, top, small, rule.power, den_rows=bottom)
        self.log.append(Step(rule.target, "update", 0))
        self.state[rule.target] = ops.keep(new)
        self._forget(rule.target)
        if rule.target not in self._fresh and isinstance(old, DataFrame):
            discard(old)
        self._fresh.discard(rule.target)

    def _forget(self, name: str) -> None:
        gone = [seq for seq in self.known if name in seq or f"{name}'" in seq]
        for seq in gone:
            found = self.known.pop(seq)
            if isinstance(found.data, DataFrame):
                discard(found.data)

    def cycle(self) -> dict[str, Any]:
        for rule in self.model.rules:
            self.update(rule)
        return self.state

    def error(self, square: float) -> float:
        """Squared error as a share of X's square, from products that the cycles have or will use."""
        left, right = words(self.model.left), words(self.model.right)
        dot = self.ops.read(self.ops.trace(self.small(flip(left) + ("X", *right))))
        norm = self.ops.read(self.ops.small_dot(self.small(flip(left) + left), self.small(flip(right) + right)))
        return (square - 2 * dot + norm) / square if square else 0.0


def start_state(ops, model: Model, rows, cols) -> dict[str, Any]:
    start = {"mk": lambda s: ops.start(s, rows), "nk": lambda s: ops.start(s, cols), "kk": lambda s: ops.small(s, rows)}
    return {s: start[shape](s) for s, shape in model.shapes.items()}
