"""The fit path: rules against written-out cycles and NumPy, large k, restart, heavy ids, validation, passes."""

import numpy as np
import pytest

from nnfactor.operators import analysis, baselines
from nnfactor.plans import chain, engine, kernels, rules
from nnfactor.session import checkpoint
from nnfactor.sources import synthetic

from test_models import dense, rows_of, small_of


@pytest.fixture(scope="module")
def x(spark):
    return checkpoint(synthetic.sparse_matrix(spark, 48, 16, 0.25).where("i <> 5"))


def wide(v, k):
    if isinstance(v, np.ndarray):
        return v
    return rows_of(kernels.to_wide(v, k) if "f" in v.columns else v)


@pytest.mark.parametrize(("model", "k"), [("two_factor", 3), ("convex", 3), ("tri", 3), ("two_factor", 10), ("convex", 10), ("tri", 10)])
def test_rules_equal_numpy(spark, x, model, k):
    """Factors and errors of planned rules are those of the written-out cycles; errors cost no pass of their own but convex's, which the next cycle uses."""
    fit = engine.fit(x, spark.range(48), spark.range(16), engine.FitConfig(model=model, k=k, max_iter=2, tol=0))
    data = dense([tuple(r) for r in x.collect()], 48, 16)
    want = baselines.numpy_reference(data, k, model, 2)
    for name, v in fit.factors.items():
        got = small_of(k, v) if name == "S" and not isinstance(v, np.ndarray) else wide(v, k)
        assert np.allclose(got, want[name], rtol=1e-8), name
    left = {"two_factor": want["F"], "convex": data @ want["W"], "tri": want["F"] @ want["S"]}[model]
    error = ((data - left @ want["G"].T) ** 2).sum() / (data**2).sum()
    assert fit.history[-1]["rel"] == pytest.approx(error, rel=1e-6)
    passes = {"two_factor": 4, "convex": 9, "tri": 4}[model]  # two cycles; convex ends with the pass of its third
    assert sum(s.passes for s in fit.steps) == passes


def test_large_k_stops_saves_and_clusters(spark, x, tmp_path):
    config = engine.FitConfig(model="tri", k=10, max_iter=2, tol=0, path=str(tmp_path / "fit"))
    one = engine.fit(x, spark.range(48), spark.range(16), config)
    config.max_iter = 3
    two = engine.fit(x, spark.range(48), spark.range(16), config)
    assert [h["iter"] for h in two.history] == [3] and two.history[0]["rel"] < one.history[-1]["rel"]
    assert engine.fit(x, spark.range(48), spark.range(16), engine.FitConfig(k=10, max_iter=50, tol=0.9)).history[-1]["iter"] == 2
    f = rows_of(kernels.to_wide(two.factors["F"], 10))
    assert [r.cluster for r in two.assign("F").orderBy("id").collect()] == np.argmax(np.round(f, 6), axis=1).tolist()
    assert analysis.top_ids(two.factors["G"], 3).count() == 30


def test_heavy_ids(spark):
    """Half of the cells in one column and many in one row: the same factors, with those cells dealt over all tasks."""
    cells = [(i, 0, float(i % 7 + 1)) for i in range(200)] + [(3, j, 2.0) for j in range(1, 60)] + [(i, i % 50 + 1, 1.0) for i in range(100, 200)]
    x = spark.createDataFrame(cells, "i bigint, j bigint, v double")
    ops = engine.operations(2)
    layouts = engine.lay_out(x, spark.range(200), spark.range(60), 4, task_cells=40)
    try:
        assert sorted(layouts.heavy) == ["i", "j"] and layouts.by_col.where("j = 0").count() == 0
        laid, f, g = engine.Laid(ops, layouts), ops.start("F", layouts.rows), ops.start("G", layouts.cols)
        for share in (False, True):
            for v, inner, out in ((f, "i", "j"), (g, "j", "i")):
                assert np.array_equal(rows_of(laid.merge(None, v, inner, out, share=share)), rows_of(ops.merge(x, v, inner, out)))
        assert engine.facts(layouts) == sum(v * v for *_, v in cells)
    finally:
        layouts.release()


@pytest.mark.parametrize("bad", [(0, 1, -5.0), (0, 1, float("nan")), (0, 1, None), (0, 0, 1.0)])
def test_fit_refuses(spark, bad):
    x = spark.createDataFrame([(0, 0, 1.0), bad], "i bigint, j bigint, v double")
    with pytest.raises(ValueError, match="nonnegative"):
        engine.fit(x, spark.range(1), spark.range(2), engine.FitConfig(k=2, max_iter=1))
    if bad[2] is None or bad[2] != bad[2]:
        with pytest.raises(ValueError, match="nonnegative"):
            baselines.validate(x, "clip")


def test_planned_orders():
    sizes = rules.Sizes(1 << 22, 1 << 12, 8, 1 << 27)
    run = rules.Run(None, None, {}, rules.MODELS["convex"], sizes)
    assert run.plan(rules.words("X' X W"))[1] == 1  # X'(XW)
    assert run.plan(rules.words("G W' X' X W"), fused=True)[1] == 1  # G((W'X')(XW)), never (GW')..
    assert not run.expressible(("G",), ("W'",)) and not run.expressible(("X'",), ("X",))
    assert chain.jobs_of("convex", "gram") == (14, 4)
