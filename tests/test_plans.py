"""Physical plans, chain planning and the cost ledger."""

import math
from pathlib import Path

import pytest

from nnfactor.operators import models, multiply as mm
from nnfactor.plans import chain, cost, engine
from nnfactor.sources import synthetic


def text_of(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_layouts_spare_moving_x(spark):
    x = synthetic.sparse_matrix(spark, 256, 32, 0.25)
    layouts = engine.lay_out(x, spark.range(256), spark.range(32), 4)
    layouts.by_row.count()
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        o = models.Frames(2)
        f = o.start("F", layouts.rows)
        plan = text_of(mm.outer_merge(layouts.by_row, f, "i", "j", "shuffle_hash"))
        above = plan.split("InMemoryTableScan")[0]
        assert "ShuffledHashJoin" in plan and "CartesianProduct" not in plan
        assert above.count("Exchange hashpartitioning(id") == 1 and above.count("Exchange hashpartitioning(") == 1  # that of the sums, by output id
        shared = text_of(mm.share_right_sparse(layouts.by_row, o.start("G", layouts.cols), "j", "i")).split("InMemoryTableScan")[0]
        assert "Exchange hashpartitioning" not in shared and "BroadcastHashJoin" in shared
        right = text_of(mm.share_right(f, o.small("S", f)))
        assert "hashpartitioning" not in right and "BroadcastNestedLoopJoin" in right
        assert text_of(mm.self_gram(f)).count("Exchange") == 1
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
        layouts.release()


def test_association():
    m, n, k = 1 << 22, 1 << 12, 8
    x, f, g, w = chain.Operand("X", m, n, nnz=m * n >> 7), chain.Operand("F", m, k), chain.Operand("G", n, k), chain.Operand("W", n, k)
    chosen = chain.plan([g, f.t, f])
    assert chosen.text == "(G (F' F))" and chosen.jobs == 2 and [p.scheme for p in chosen.products] == ["self_gram", "share_right"]
    assert chain.fixed_plan(((g, f.t), f)).cost > 100 * chosen.cost
    assert chain.plan([x.t, x, w]).text == "(X' (X W))"
    assert chain.scheme_for(x.t, chain.Operand("F", 1 << 34, k), share_limit=1 << 20, task_limit=1 << 10)[0] == "outer_merge"


@pytest.mark.parametrize(("model", "variant", "jobs", "passes"), [("two_factor", "paper", 10, 2), ("convex", "paper", 16, 4), ("convex", "small", 15, 4), ("convex", "gram", 14, 4), ("tri", "paper", 23, 3)])
def test_jobs(model, variant, jobs, passes):
    assert chain.jobs_of(model, variant) == (jobs, passes)


def test_the_ledger_shows_what_moves(spark):
    x = synthetic.sparse_matrix(spark, 4096, 1024, 2**-6)
    o = models.Frames(4)
    f = o.start("F", spark.range(4096))
    for tag, df in (("big", mm.outer_merge(x, f, "i", "j")), ("tiny", mm.self_gram(f))):
        with cost.tagged(spark, tag):
            cost.run(df)
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    [log] = [p for p in Path(spark.conf.get("spark.eventLog.dir").removeprefix("file://")).rglob("*") if p.is_file() and not p.name.startswith(".")]
    big, tiny = cost.ledger(str(log), ["big", "tiny"])
    assert big["shuffle_bytes"] > 20 * tiny["shuffle_bytes"] > 0 and big["jobs"] and big["share"] + tiny["share"] == pytest.approx(1)


def test_slopes_and_speedups(spark):
    assert cost.slope([(1, 3), (2, 12), (4, 48)]) == pytest.approx(2)
    rows = spark.createDataFrame([(1, 8.0), (2, 4.0), (4, 3.2)], "r int, seconds double")
    assert [r.speedup for r in cost.speedup(rows).orderBy("r").collect()] == [1, 2, 2.5]
    assert cost.loglog_slope(rows, "r", "seconds").first().slope == pytest.approx(cost.slope([(r.r, r.seconds) for r in rows.collect()]))
    assert math.isfinite(cost.best_of(lambda: 1.0, 2))
