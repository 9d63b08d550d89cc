"""NumPy kernels over Arrow batches for large k, where one column for each component no longer pays.

Factors are rows (id, f array<double>); small matrices are NumPy arrays on the
driver (k x k only). Each task folds its part into few rows before anything is
shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from nnfactor.operators.models import START

#: Ids that a task holds before it passes its sums on.
HOLD = 100_000


def to_array(v: DataFrame) -> DataFrame:
    return v.select("id", F.array(*(c for c in v.columns if c != "id")).alias("f"))


def to_wide(v: DataFrame, k: int) -> DataFrame:
    return v.select("id", *(F.col("f")[c].alias(f"f{c}") for c in range(k)))


def _matrix(column: pa.Array, k: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, k)


def _batch(ids: np.ndarray, values: np.ndarray) -> pa.RecordBatch:
    k = values.shape[1] if values.ndim == 2 else 0
    lists = pa.ListArray.from_arrays(pa.array(np.arange(len(ids) + 1) * k, pa.int32()), pa.array(np.ascontiguousarray(values).reshape(-1)))
    return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), lists], names=["id", "f"])


def _fold(ids: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums of the rows of each id."""
    order = np.argsort(ids, kind="stable")
    ids, values = ids[order], values[order]
    starts = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))
    return ids[starts], np.add.reduceat(values, starts, axis=0)


def _sums(batches: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    held: list[tuple[np.ndarray, np.ndarray]] = []
    n = 0
    for ids, values in batches:
        if not len(ids):
            continue
        held.append(_fold(ids, values))
        n += len(held[-1][0])
        if n > HOLD:
            held = [_fold(np.concatenate([i for i, _ in held]), np.concatenate([v for _, v in held]))]
            n = len(held[0][0])
            if n > HOLD // 2:
                yield _batch(*held[0])
                held, n = [], 0
    if held:
        yield _batch(*_fold(np.concatenate([i for i, _ in held]), np.concatenate([v for _, v in held])))


def pairs(x: DataFrame, v: DataFrame, inner: str, out: str) -> DataFrame:
    """Cells of x with the factor row of their inner id: o, v, f."""
    return x.select(F.col(inner).alias("t"), F.col(out).alias("o"), "v").join(v.withColumnRenamed("id", "t"), "t").select("o", "v", "f")


def folded(joined: DataFrame, k: int) -> DataFrame:
    """Outer products and their sums within a task, then one shuffle of sums."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return _sums((b.column(0).to_numpy(), _matrix(b.column(2), k) * b.column(1).to_numpy()[:, None]) for b in batches)

    def final(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for b in batches:  # sums are added as they come: a task holds its own ids once
            if b.num_rows:
                ids, values = b.column(0).to_numpy(), _matrix(b.column(1), k)
                held = _fold(ids, values) if held is None else _fold(np.concatenate([held[0], ids]), np.concatenate([held[1], values]))
        if held is not None:
            yield _batch(*held)

    schema = "id bigint, f array<double>"
    return joined.mapInArrow(partial, schema).repartition("id").mapInArrow(final, schema)


def local_merge(x: DataFrame, v: DataFrame, inner: str, out: str, k: int, hint: str | None = None) -> DataFrame:
    """Sparse cells times a factor: outer products and their sums within a task, then one shuffle of sums."""
    return folded(pairs(x, v.hint(hint) if hint else v, inner, out), k)


def _small(rows: DataFrame, make, k: int) -> np.ndarray:
    """Sum of a k x k matrix that each task gives once; summed by row and cell before the driver gets k * k values."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((k, k))
        for b in batches:
            total += make(b)
        yield _batch(np.arange(k), total)

    cells = rows.mapInArrow(partial, "id bigint, f array<double>").select("id", F.posexplode("f").alias("q", "v")).groupBy("id", "q").agg(F.sum("v").alias("v"))
    got, out = cells.toArrow(), np.zeros((k, k))
    out[got["id"].to_numpy(), got["q"].to_numpy()] = got["v"].to_numpy()
    return out


def self_gram(v: DataFrame, k: int) -> np.ndarray:
    return _small(v.select("f"), lambda b: (lambda m: m.T @ m)(_matrix(b.column(0), k)), k)


def cross_gram(a: DataFrame, b: DataFrame, k: int) -> np.ndarray:
    joined = a.join(b.withColumnRenamed("f", "g"), "id").select("f", "g")
    return _small(joined, lambda x: _matrix(x.column(0), k).T @ _matrix(x.column(1), k), k)


class Error(NamedTuple):
    objective: float
    rel: float


class Blocks:
    """The product operations of operators.models for large k."""

    def __init__(self, k: int, hint: str | None = None):
        self.k, self.hint = k, hint

    def start(self, name: str, ids: DataFrame) -> DataFrame:
        a, b = START[name]
        return ids.select("id", F.transform(F.sequence(F.lit(0), F.lit(self.k - 1)), lambda c: ((F.col("id") * a + c * b) % 17 + 1).cast("double")).alias("f"))

    def small(self, name: str, like) -> np.ndarray:
        a, b = START[name]
        p, q = np.indices((self.k, self.k))
        return ((p * a + q * b) % 17 + 1).astype(float)

    def merge(self, x, v, inner, out, tag="", share=False):
        return self.total(self.pair(x, v, inner, out, share))

    def pair(self, x, v, inner, out, share=False):
        return pairs(x, F.broadcast(v) if share else v.hint(self.hint) if self.hint else v, inner, out)

    def total(self, joined):
        return folded(joined, self.k)

    def merge_small(self, v, small):
        return self.right(v, small)

    def identity(self, like):
        return np.eye(self.k)

    def square(self, x):
        return float(x.agg(F.sum(F.col("v") * F.col("v"))).first()[0] or 0.0)

    def dot(self, a, b):
        return float(np.trace(cross_gram(a, b, self.k)))

    def small_dot(self, a, b):
        return float((a * b).sum())

    def trace(self, a):
        return float(np.trace(a))

    def read(self, scalar):
        return scalar

    def error(self, square, dot, small):
        """square - 2 dot + small, and its share of square."""
        objective = square - 2 * dot + small
        return Error(objective, objective / square if square else 0.0)

    def gram(self, v):
        return self_gram(v, self.k)

    def cross(self, a, b):
        return cross_gram(a, b, self.k)

    def right(self, v, small):
        k = self.k

        def run(batches):
            for b in batches:
                yield _batch(b.column(0).to_numpy(), _matrix(b.column(1), k) @ small)

        return v.mapInArrow(run, "id bigint, f array<double>")

    def update(self, v, num, small, power=1, den_rows=None):
        k = self.k
        zero = F.array_repeat(F.lit(0.0), k)
        rows = v.join(num.withColumnRenamed("f", "n"), "id", "left").withColumn("n", F.coalesce("n", zero))
        rows = rows.join(den_rows.withColumnRenamed("f", "b"), "id", "left").withColumn("b", F.coalesce("b", zero)) if den_rows is not None else rows.withColumn("b", F.col("f"))

        def run(batches):
            for x in batches:
                f, n, den = _matrix(x.column(1), k), _matrix(x.column(2), k), _matrix(x.column(3), k) @ small
                with np.errstate(divide="ignore", invalid="ignore"):
                    yield _batch(x.column(0).to_numpy(), np.where(den > 0, f * (n / den) ** power, 0.0))

        return rows.select("id", "f", "n", "b").mapInArrow(run, "id bigint, f array<double>")

    def small_product(self, a, b):
        return a @ b

    def small_transpose(self, a):
        return a.T

    def small_update(self, s, num, den):
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(den > 0, s * np.sqrt(num / den), 0.0)

    def keep(self, v):
        """Small matrices are actions, so what feeds several of them is cut loose."""
        from nnfactor.session import checkpoint

        return checkpoint(v) if isinstance(v, DataFrame) else v
