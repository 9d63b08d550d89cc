"""The product operations as SQL text, so that a model's cycle also gives a script to check against.

Each operation adds a common table and returns its name; schemas are those of
operators.multiply.
"""

from __future__ import annotations

from nnfactor.operators.models import START, start_cell


class Script:
    def __init__(self, k: int):
        self.k, self.tables = k, []

    def table(self, body: str, prefix: str = "t") -> str:
        name = f"{prefix}{len(self.tables)}"
        self.tables.append(f"{name} as materialized ({body})")
        return name

    def text(self, final: str) -> str:
        return "with " + ",\n".join(self.tables) + "\n" + final

    def _cells(self, cell) -> str:
        return ", ".join(f"{cell(p, q)} c{p}_{q}" for p in range(self.k) for q in range(self.k))

    def start(self, name, ids):
        a, b = START[name]
        return self.table("select id, " + ", ".join(f"cast((id * {a} + {c * b}) % 17 + 1 as double) f{c}" for c in range(self.k)) + f" from {ids}")

    def small(self, name, like):
        return self.table("select " + self._cells(lambda p, q: f"cast({start_cell(name, p, q)} as double)"))

    def merge(self, x, v, inner, out, tag="", share=False):
        return self.table(f"select {out} id, " + ", ".join(f"sum(v * f{c}) f{c}" for c in range(self.k)) + f" from {x} join {v} on {inner} = id group by {out}")

    def identity(self, like):
        return self.table("select " + self._cells(lambda p, q: f"{float(p == q)}::double"))

    def merge_small(self, v, small):
        return self.right(v, small)

    def gram(self, v):
        return self.table("select " + self._cells(lambda p, q: f"sum(f{min(p, q)} * f{max(p, q)})") + f" from {v}")

    def cross(self, a, b):
        return self.table("select " + self._cells(lambda p, q: f"sum(a.f{p} * b.f{q})") + f" from {a} a join {b} b on a.id = b.id")

    def right(self, v, small):
        return self.table("select id, " + ", ".join(" + ".join(f"f{p} * c{p}_{q}" for p in range(self.k)) + f" f{q}" for q in range(self.k)) + f" from {v}, {small}")

    def update(self, v, num, small, power=1, den_rows=None):
        own = "b" if den_rows else "v"
        columns = []
        for q in range(self.k):
            den = " + ".join(f"coalesce({own}.f{p}, 0) * c{p}_{q}" for p in range(self.k))
            n = f"coalesce(n.f{q}, 0)"
            step = f"v.f{q} * {n} / ({den})" if power == 1 else f"v.f{q} * sqrt({n} / ({den}))"
            columns.append(f"case when ({den}) > 0 then {step} else 0.0::double end f{q}")
        more = f" left join {den_rows} b on v.id = b.id" if den_rows else ""
        return self.table(f"select v.id, {', '.join(columns)} from {v} v left join {num} n on v.id = n.id{more}, {small}")

    def small_product(self, a, b):
        return self.table("select " + self._cells(lambda p, q: " + ".join(f"a.c{p}_{t} * b.c{t}_{q}" for t in range(self.k))) + f" from {a} a, {b} b")

    def small_transpose(self, a):
        return self.table("select " + self._cells(lambda p, q: f"c{q}_{p}") + f" from {a}")

    def small_update(self, s, num, den):
        return self.table("select " + self._cells(lambda p, q: f"case when d.c{p}_{q} > 0 then s.c{p}_{q} * sqrt(n.c{p}_{q} / d.c{p}_{q}) else 0.0::double end") + f" from {s} s, {num} n, {den} d")

    def square(self, x):
        return self.table(f"select sum(v * v) s from {x}")

    def dot(self, a, b):
        return self.table("select sum(" + " + ".join(f"a.f{c} * b.f{c}" for c in range(self.k)) + f") s from {a} a join {b} b on a.id = b.id")

    def small_dot(self, a, b):
        return self.table("select " + " + ".join(f"a.c{p}_{q} * b.c{p}_{q}" for p in range(self.k) for q in range(self.k)) + f" s from {a} a, {b} b")

    def error(self, square, dot, small):
        value = "x.s - 2 * y.s + z.s"
        return self.table(f"select {value} objective, ({value}) / x.s rel from {square} x, {dot} y, {small} z")

    def keep(self, v):
        return v
