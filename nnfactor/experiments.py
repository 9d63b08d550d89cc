"""The experiments, on the given tables and on synthetic matrices; python -m nnfactor.experiments ID.. [--sf DIR] [--repeats N].

E1 cost of the parts of one G update; E2 time of a cycle over m; E3 over
density; E4 over k; E5 over reducers; E6 over fractions of the text matrix;
E7 description of the data; E8 a long fit; E9 chosen and rejected plans.
Results are JSON lines with the setting, so runs can be compared.
"""

from __future__ import annotations

import argparse
import json
import tempfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.operators import baselines, models
from nnfactor.plans import cost, engine
from nnfactor.plans.kernels import Blocks
from nnfactor.session import LEDGER, checkpoint, local_session
from nnfactor.sources import synthetic, tables as t, text

MODELS = ("two_factor", "convex", "tri")


def ops_for(k: int):
    return models.Frames(k, hint="shuffle_hash", cut=True) if k <= engine.WIDE else Blocks(k, hint="shuffle_hash")


def cycle_seconds(x: DataFrame, rows: DataFrame, cols: DataFrame, model: str, k: int, repeats: int = 1) -> float:
    """Best time of one cycle, X laid out beforehand."""
    layouts = engine.lay_out(x, rows, cols)
    layouts.by_row.count(), layouts.by_col.count()
    ops = ops_for(k)
    laid = engine.Laid(ops, layouts)

    def once() -> float:
        state = models.start_state(ops, model, layouts.rows, layouts.cols)
        out = models.CYCLES[model](laid, layouts.by_row, state)
        return sum(cost.run(v) for v in out.values() if isinstance(v, DataFrame))

    import time

    def timed() -> float:
        began = time.time()
        once()
        return time.time() - began

    seconds = cost.best_of(timed, repeats)
    layouts.release()
    return seconds


def matrix(spark: SparkSession, sf_dir: str, name: str):
    m = t.MATRICES[name]
    return m.build(spark, sf_dir), m.rows(spark, sf_dir), m.cols(spark, sf_dir)


def e1(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    """Seconds and shuffled bytes of X'F, F'F, G(F'F) and the update."""
    x, rows, cols = matrix(spark, sf_dir, "order_part")
    layouts, ops = engine.lay_out(x, rows, cols), models.Frames(8, hint="shuffle_hash")
    layouts.by_row.count()
    f, g = checkpoint(ops.start("F", layouts.rows)), checkpoint(ops.start("G", layouts.cols))
    num, gram = checkpoint(ops.merge(layouts.by_row, f, "i", "j")), checkpoint(ops.gram(f))
    steps = {"XtF": lambda: ops.merge(layouts.by_row, f, "i", "j"), "FtF": lambda: ops.gram(f), "GFtF": lambda: ops.right(g, gram), "update": lambda: ops.update(g, num, gram)}
    for tag, make in steps.items():
        for _ in range(repeats):
            with cost.tagged(spark, tag):
                cost.run(make())
    layouts.release()
    log = spark.conf.get("spark.eventLog.dir", None)
    if spark.conf.get("spark.eventLog.enabled", "false") != "true" or not log:
        return [{"id": "E1", "note": "needs spark.eventLog.enabled"}]
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    files = [p for p in Path(log.removeprefix("file://")).rglob("*") if p.is_file() and spark.sparkContext.applicationId in p.as_posix() and "appstatus" not in p.name]
    return [{"id": "E1", **entry} for entry in cost.ledger(str(files[0]), list(steps))]


def e2(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    out = []
    for model in MODELS:
        points = []
        for p in range(10, 19, 2):
            x = checkpoint(synthetic.sparse_matrix(spark, 1 << p, 1 << 9, 2**-7))
            s = cycle_seconds(x, spark.range(1 << p), spark.range(1 << 9), model, 8, repeats)
            points.append((1 << p, s))
            out.append({"id": "E2", "model": model, "m": 1 << p, "n": 1 << 9, "k": 8, "seconds": s})
        out.append({"id": "E2", "model": model, "slope_low": cost.slope(points[:3]), "slope_high": cost.slope(points[-2:])})
    return out


def e3(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    points = []
    for e in range(-9, -4):
        x = checkpoint(synthetic.sparse_matrix(spark, 1 << 16, 1 << 10, 2.0**e))
        points.append((x.count(), cycle_seconds(x, spark.range(1 << 16), spark.range(1 << 10), "two_factor", 8, repeats)))
    return [*({"id": "E3", "nnz": n, "seconds": s} for n, s in points), {"id": "E3", "slope": cost.slope(points)}]


def e4(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    x, rows, cols = (checkpoint(d) for d in matrix(spark, sf_dir, "cust_part"))
    points = [(k, cycle_seconds(x, rows, cols, "two_factor", k, repeats)) for k in (8, 16, 32, 64, 128)]
    return [*({"id": "E4", "k": k, "seconds": s} for k, s in points), {"id": "E4", "slope": cost.slope(points)}]


def e5(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    """Speedup over reducers: of a whole cycle, and of the merging and gram products alone."""
    before = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    x, rows, cols = (checkpoint(d) for d in matrix(spark, sf_dir, "order_part"))
    out = []
    for r in (1, 2, 4, 8):
        spark.conf.set("spark.sql.shuffle.partitions", r)
        ops = models.Frames(8)
        f = checkpoint(ops.start("F", rows))
        parts = cost.best_of(lambda: cost.run(ops.merge(x, f, "i", "j")) + cost.run(ops.gram(f)), repeats)  # noqa: B023
        out.append({"id": "E5", "r": r, "cycle_s": cycle_seconds(x, rows, cols, "two_factor", 8, repeats), "products_s": parts})
    for k, v in before.items():
        spark.conf.set(k, v)
    return [o | {"cycle_speedup": out[0]["cycle_s"] / o["cycle_s"], "products_speedup": out[0]["products_s"] / o["products_s"]} for o in out]


def e6(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    x = checkpoint(text.doc_term(spark, sf_dir))
    rows, cols = checkpoint(t.ids_of(spark, sf_dir, "documents", "doc_id")), spark.range(text.TOP_WORDS)
    out = []
    for model in MODELS:
        points = [(20 * p, cycle_seconds(x.where(F.col("i") % 5 < p), rows.where(F.col("id") % 5 < p), cols, model, 8, repeats)) for p in range(1, 6)]
        out += [{"id": "E6", "model": model, "percent": p, "seconds": s} for p, s in points] + [{"id": "E6", "model": model, "slope": cost.slope(points)}]
    return out


def e7(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    from nnfactor.registry import describe

    return [{"id": "E7", **r.asDict()} for r in describe(spark, sf_dir).collect()]


def e8(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    return [{"id": "E8", "history": engine.fit(*matrix(spark, sf_dir, "order_part"), engine.FitConfig(k=8, max_iter=10, tol=0)).history}]


def e9(spark: SparkSession, sf_dir: str, repeats: int) -> list[dict]:
    """Chosen against rejected: association of the denominator and of X'XW, layouts kept or made anew."""
    x = checkpoint(synthetic.sparse_matrix(spark, 1 << 11, 1 << 9, 2**-5))  # what is rejected is quadratic
    rows, cols, ops = spark.range(1 << 11), spark.range(1 << 9), models.Frames(2)
    f, g, w = (checkpoint(ops.start(n, d)) for n, d in (("F", rows), ("G", cols), ("W", cols)))
    pairs = {
        "denominator": (lambda: ops.right(g, ops.gram(f)), lambda: baselines.denominator_left_first(f, g)),
        "X'XW": (lambda: ops.merge(x, ops.merge(x, w, "j", "i"), "i", "j"), lambda: baselines.convex_gram_first(x, w)),
        "gram": (lambda: ops.gram(f), lambda: ops.cross(f, f)),
    }
    return [{"id": "E9", "what": what, "chosen_s": cost.best_of(lambda: cost.run(a()), repeats), "rejected_s": cost.best_of(lambda: cost.run(b()), repeats)} for what, (a, b) in pairs.items()]  # noqa: B023


EXPERIMENTS = {"E1": e1, "E2": e2, "E3": e3, "E4": e4, "E5": e5, "E6": e6, "E7": e7, "E8": e8, "E9": e9}


def main() -> None:
    arguments = argparse.ArgumentParser()
    arguments.add_argument("ids", nargs="*", default=list(EXPERIMENTS))
    arguments.add_argument("--sf", default="/root/testdata/sf0.1")
    arguments.add_argument("--repeats", type=int, default=2)
    given = arguments.parse_args()
    spark = local_session(settings=LEDGER | {"spark.eventLog.dir": tempfile.mkdtemp()})
    for one in given.ids:
        for row in EXPERIMENTS[one](spark, given.sf, given.repeats):
            print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main()
