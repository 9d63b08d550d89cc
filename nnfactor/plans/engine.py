"""Fitting a model: layouts, cycles, stopping, saving, restart.

X is laid out once by row and once by column (hash-partitioned, kept in memory
or on disk), so no pass over it moves it again; factors move instead. Ids with
more cells than a task should have are kept apart: their cells lie anywhere, and
their few factor rows are sent to them. Every cycle ends in reliably written
factors, which cuts lineage and is where a fit goes on after a loss.

The rules of a model are planned and run by plans.rules, the same for factors
with a column for each component and for factors in arrays.
"""

from __future__ import annotations

import json
import math
import time
from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any

import numpy as np
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.operators import models
from nnfactor.plans import chain, rules
from nnfactor.plans.kernels import Blocks
from nnfactor.session import checkpoint

#: Components up to which factors have a column for each; beyond, kernels work on arrays.
WIDE = 8
#: Cells that one task should have; an id with more of them is kept apart.
TASK_CELLS = 4_000_000


@dataclass
class FitConfig:
    model: str | rules.Model = "two_factor"
    k: int = 8
    max_iter: int = 10
    tol: float = 1e-4
    check_every: int = 1  # 0: errors are never computed, max_iter cycles are run
    share_limit: int = chain.SHARE_LIMIT
    partitions: int | None = None
    path: str | None = None  # where each cycle's factors are saved


@dataclass
class Fitted:
    model: str
    factors: dict[str, Any]
    history: list[dict] = field(default_factory=list)
    steps: list[rules.Step] = field(default_factory=list)

    def assign(self, side: str) -> DataFrame:
        from nnfactor.operators.analysis import assign

        return assign(self.factors[side])


@dataclass
class Layouts:
    """X by row and by column, without the cells of heavy ids; those beside it, by side 'i' or 'j'."""

    by_row: DataFrame
    by_col: DataFrame
    rows: DataFrame
    cols: DataFrame
    nnz: int = 0
    heavy: dict[str, tuple[DataFrame, DataFrame]] = field(default_factory=dict)  # cells, ids

    def light(self, key: str) -> DataFrame:
        return self.by_row if key == "i" else self.by_col

    def release(self) -> None:
        for d in (self.by_row, self.by_col, *(c for c, _ in self.heavy.values())):
            d.unpersist()


def lay_out(x: DataFrame, rows: DataFrame, cols: DataFrame, partitions: int | None = None, task_cells: int = TASK_CELLS) -> Layouts:
    x = checkpoint(x)  # both layouts, and tasks that are lost, start from here
    nnz = x.count()
    n = partitions or max(int(x.sparkSession.conf.get("spark.sql.shuffle.partitions")), math.ceil(nnz / task_cells))
    heavy, light = {}, {}
    for key in "ij":
        # at most nnz / task_cells ids, so they may be held by every task
        ids = None if nnz <= task_cells else checkpoint(x.groupBy(F.col(key).alias("id")).count().where(F.col("count") > task_cells).select("id"))
        if ids is None or ids.isEmpty():
            light[key] = x.repartition(n, key).persist(StorageLevel.MEMORY_AND_DISK)
            continue
        light[key] = x.join(F.broadcast(ids), x[key] == ids["id"], "left_anti").repartition(n, key).persist(StorageLevel.MEMORY_AND_DISK)
        heavy[key] = x.join(F.broadcast(ids), x[key] == ids["id"], "left_semi").repartition(n).persist(StorageLevel.MEMORY_AND_DISK), ids
    return Layouts(light["i"], light["j"], checkpoint(rows), checkpoint(cols), nnz, heavy)


class Laid:
    """Product operations that send each pass over X to the layout keyed by its inner id.

    A shared factor needs X by the output id instead, so that sums stay in place.
    """

    def __init__(self, ops, layouts: Layouts):
        self._ops, self._layouts = ops, layouts

    def __getattr__(self, name: str):
        return getattr(self._ops, name)

    def merge(self, x, v, inner, out, tag="", share=False):
        ops, share = self._ops, share or tag in getattr(self._ops, "share", ())
        key = out if share else inner
        light = ops.pair(self._layouts.light(key), v, inner, out, share)
        if key not in self._layouts.heavy:
            return ops.total(light)
        cells, ids = self._layouts.heavy[key]
        if share:  # output ids of the two parts differ
            return ops.total(light).unionByName(ops.total(ops.pair(cells, v, inner, out, True)))
        few = v.join(F.broadcast(ids), "id", "left_semi")
        return ops.total(light.unionByName(ops.pair(cells, few, inner, out, True)))


def iterate(step: Callable[[], dict], error: Callable[[], float], max_iter: int, tol: float, check_every: int = 1, done: Callable[[int, dict], None] | None = None, first: int = 1) -> list[dict]:
    """Cycles until the relative error falls by less than tol, or max_iter are done."""
    history, before = [], None
    for n in range(first, max_iter + 1):
        began = time.time()
        state = step()
        entry = {"iter": n, "seconds": time.time() - began}
        if done:
            done(n, state)
        if check_every and n % check_every == 0:
            entry["rel"] = error()
            if before is not None and before - entry["rel"] < tol * max(before, 1e-300):
                history.append(entry)
                break
            before = entry["rel"]
        history.append(entry)
    return history


def save(spark: SparkSession, state: dict, path: str, n: int) -> None:
    """Write the factors of cycle n; readers take the last directory that is complete."""
    for name, v in state.items():
        if isinstance(v, np.ndarray):
            v = spark.createDataFrame([(p, row.tolist()) for p, row in enumerate(v)], "id bigint, f array<double>")
        v.write.mode("overwrite").parquet(f"{path}/iter={n}/{name}")


def last_saved(spark: SparkSession, path: str, names) -> tuple[int, dict] | None:
    """The last cycle of which all factors are complete."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return None
    found = [int(s.getPath().getName().split("=")[1]) for s in fs.listStatus(root) if s.getPath().getName().startswith("iter=")]
    for n in sorted(found, reverse=True):
        if all(fs.exists(jvm.org.apache.hadoop.fs.Path(f"{path}/iter={n}/{name}/_SUCCESS")) for name in names):
            return n, {name: spark.read.parquet(f"{path}/iter={n}/{name}") for name in names}
    return None


def facts(layouts: Layouts) -> float:
    """The sum of squares of X; raises if X is no nonnegative matrix with unique cells. Shuffles nothing but sums."""
    square = 0.0
    for cells in (layouts.by_row, *(c for k, (c, _) in layouts.heavy.items() if k == "i")):
        of = lambda where: F.count(F.when(F.expr(where), 1))
        # a layout by row has equal cells in one task, so this grouping stays there
        each = cells.groupBy("i", "j").agg(F.count("*").alias("n"), F.sum(F.col("v") * F.col("v")).alias("s"), of("v is null or i is null or j is null or v < 0 or isnan(v) or abs(v) = double('Infinity')").alias("bad"))
        got = each.agg(F.sum("s").alias("s"), F.sum("bad").alias("bad"), F.count(F.when(F.col("n") > 1, 1)).alias("repeated")).first()
        if got.bad or got.repeated:
            raise ValueError(f"not a nonnegative matrix with unique cells: {got.bad} null, negative or infinite values, {got.repeated} repeated cells")
        square += got.s or 0.0
    return square


def operations(k: int):
    return models.Frames(k, hint="shuffle_hash", cut=True) if k <= WIDE else Blocks(k, hint="shuffle_hash")


def fit(x: DataFrame, rows: DataFrame, cols: DataFrame, config: FitConfig) -> Fitted:
    """Fit a model to cells (i, j, v) with the given row and column ids."""
    model = rules.MODELS[config.model] if isinstance(config.model, str) else config.model
    ops, spark = operations(config.k), x.sparkSession
    layouts = lay_out(x, rows, cols, config.partitions)
    try:
        square = facts(layouts)
        state, first = rules.start_state(ops, model, layouts.rows, layouts.cols), 1
        if config.path and (found := last_saved(spark, config.path, state)):
            saved = {name: _read_small(v, config.k) if isinstance(state[name], np.ndarray) else checkpoint(v) for name, v in found[1].items()}
            first, state = found[0] + 1, saved
        sizes = rules.Sizes(layouts.rows.count(), layouts.cols.count(), config.k, layouts.nnz)
        run = rules.Run(Laid(ops, layouts), layouts.by_row, state, model, sizes, config.share_limit, bool(config.check_every))
        done = (lambda n, now: save(spark, now, config.path, n)) if config.path else None
        history = iterate(run.cycle, lambda: run.error(square), config.max_iter, config.tol, config.check_every, done, first)
    finally:
        layouts.release()
    return Fitted(config.model if isinstance(config.model, str) else "rules", run.state, history, run.log)


def _read_small(rows: DataFrame, k: int) -> np.ndarray:
    out = np.zeros((k, k))
    for r in rows.collect():  # k rows
        out[r.id] = r.f
    return out


def export(fitted: Fitted) -> str:
    """The history as JSON."""
    return json.dumps({"model": fitted.model, "history": fitted.history})
