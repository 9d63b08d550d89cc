"""The models against worked values, NumPy and each other."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from nnfactor.operators import analysis, baselines, models, multiply as mm
from nnfactor.plans import engine, kernels
from nnfactor.session import checkpoint
from nnfactor.sources import synthetic

#: A hand-made matrix with an empty row.
SMALL = [(0, 0, 2.0), (0, 2, 1.0), (1, 1, 3.0), (2, 0, 4.0), (2, 2, 2.0)]


@pytest.fixture(scope="module")
def small(spark):
    x = spark.createDataFrame(SMALL, "i bigint, j bigint, v double")
    return checkpoint(x), spark.range(4), spark.range(3)


def dense(cells, m, n):
    out = np.zeros((m, n))
    for r in cells:
        out[r[0], r[1]] = r[2]
    return out


def rows_of(v):
    names = [c for c in v.columns if c != "id"]
    return np.array([[r[c] for c in names] for r in sorted(v.collect(), key=lambda r: r.id)])


def small_of(k, s):
    r = s.first()
    return np.array([[r[f"c{p}_{q}"] for q in range(k)] for p in range(k)])


def test_products_on_the_worked_example(small):
    x, rows, cols = small
    o = models.Frames(2)
    f, g, w, s = o.start("F", rows), o.start("G", cols), o.start("W", cols), o.small("S", rows)
    assert rows_of(o.merge(x, f, "i", "j")).tolist() == [[62, 24], [24, 39], [31, 12]]
    assert small_of(2, o.gram(f)).tolist() == [[315, 205], [205, 314]]
    assert rows_of(models.convex_shared(o, x, models.convex_basis(o, x, w))).tolist() == [[120, 330], [126, 36], [60, 165]]
    assert rows_of(o.right(o.merge(x, f, "i", "j"), s)).tolist() == [[206, 464], [258, 447], [103, 232]]
    assert np.allclose(rows_of(models.two_factor_g(o, x, f, g)), [[0.0546255507, 0.0657084189], [0.0420131291, 0.0815899582], [0.0497991968, 0.0266272189]], atol=1e-10)


@pytest.mark.parametrize(("model", "rel"), [("two_factor", [0.408003, 0.210939, 0.125085]), ("convex", [5.426959, 0.174051]), ("tri", [0.800297, 0.570428])])
def test_errors_on_the_worked_example(small, model, rel):
    x, rows, cols = small
    o = models.Frames(2, cut=True)
    state = models.start_state(o, model, rows, cols)
    for want in rel:
        state = models.CYCLES[model](o, x, state)
        got = models.ERRORS[model](o, x, state).first().rel
        assert got == pytest.approx(want, abs=1e-6) or got**0.5 == pytest.approx(want, abs=1e-6)
    if model == "two_factor":
        assert rows_of(state["F"])[3].tolist() == [0, 0]


@pytest.mark.parametrize("model", ["two_factor", "convex", "tri"])
@pytest.mark.parametrize("k", [1, 3, 10])
def test_cycles_equal_numpy(spark, model, k):
    x = checkpoint(synthetic.sparse_matrix(spark, 30, 16, 0.25).where("i <> 5"))
    ops = models.Frames(k, cut=True) if k <= 8 else kernels.Blocks(k)
    state = models.start_state(ops, model, spark.range(30), spark.range(16))
    for _ in range(2):
        state = models.CYCLES[model](ops, x, state)
    want = baselines.numpy_reference(dense([tuple(r) for r in x.collect()], 30, 16), k, model, 2)
    for name, v in state.items():
        if isinstance(v, np.ndarray):
            got = v
        elif name == "S":
            got = small_of(k, v)
        else:
            got = rows_of(v if k <= 8 else kernels.to_wide(v, k))
        assert np.allclose(got, want[name], rtol=1e-8), name
        assert (got >= 0).all()


@pytest.mark.parametrize(("model", "variants"), [("convex", ["paper", "small", "gram"]), ("tri", ["paper", "reuse"])])
def test_variants_agree(small, model, variants):
    x, rows, cols = small
    o = models.Frames(2, cut=True)
    out = []
    for v in variants:
        state = models.CYCLES[model](o, x, models.start_state(o, model, rows, cols), variant=v)
        out.append(rows_of(state["G"]))
    assert all(np.allclose(out[0], y, rtol=1e-9) for y in out)


def test_schemes_agree(small):
    x, rows, cols = small
    o = models.Frames(2)
    g = o.start("G", cols)
    want = rows_of(mm.outer_merge(x, g, "j", "i"))
    assert np.array_equal(rows_of(mm.share_right_sparse(x, g, "j", "i")), want)
    assert np.array_equal(rows_of(kernels.to_wide(kernels.local_merge(x, kernels.to_array(g), "j", "i", 2), 2)), want)
    assert np.array_equal(small_of(2, mm.self_gram(g)), small_of(2, mm.cross_gram(g, g)))
    assert np.array_equal(kernels.self_gram(kernels.to_array(g), 2), small_of(2, mm.self_gram(g)))
    cells = {(r.id, r.c): r.v for r in mm.outer_merge_columns(x, g, "j", "i").collect()}
    assert cells == {(i, c): want[n, c] for n, i in enumerate((0, 1, 2)) for c in range(2)}


@pytest.mark.parametrize("m", [30, 0])
def test_left_first_denominator_forms_cells_in_blocks(spark, monkeypatch, m):
    monkeypatch.setattr(baselines, "SIDE", 7, raising=False)
    monkeypatch.setattr(baselines, "TILE", (2, 3), raising=False)
    o, none = models.Frames(3), spark.createDataFrame([(None,)], "id bigint")
    f, g = o.start("F", spark.range(m).union(none)), o.start("G", spark.range(20).union(none))
    got = baselines.denominator_left_first(f, g)
    plan = got._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan  # no row for each cell
    left, right = (np.array([[models.start_cell(name, i, c) for c in range(3)] for i in range(n)]).reshape(n, 3) for name, n in (("G", 20), ("F", m)))
    want = ((left @ right.T) @ right).tolist() if m else [[None] * 3] * 20
    assert sorted(got.collect(), key=lambda r: (r.id is None, r.id)) == [(i, *v) for i, v in enumerate(want)] + [(None,) * 4]


def test_an_exact_product_is_a_fixed_point(spark):
    o = models.Frames(2)
    f, g = o.start("F", spark.range(4)), o.start("G", spark.range(3))
    pairs = spark.range(4).select(F.col("id").alias("i")).crossJoin(spark.range(3).select(F.col("id").alias("j")))
    x = analysis.reconstruct(pairs, f, g)
    assert np.allclose(rows_of(models.two_factor_g(o, x, f, g)), rows_of(g), rtol=1e-12)
    n = analysis.normalise(f, g)
    again = {(r.i, r.j): r.v for r in analysis.reconstruct(pairs, *n).collect()}
    assert all(again[r.i, r.j] == pytest.approx(r.v) for r in x.collect())


def test_fit_falls_stops_saves_and_goes_on(spark, tmp_path):
    x = checkpoint(synthetic.sparse_matrix(spark, 64, 16, 0.25))
    config = engine.FitConfig(k=3, max_iter=3, tol=0, path=str(tmp_path / "fit"))
    one = engine.fit(x, spark.range(64), spark.range(16), config)
    rel = [h["rel"] for h in one.history]
    assert rel == sorted(rel, reverse=True) and len(rel) == 3
    config.max_iter = 5
    two = engine.fit(x, spark.range(64), spark.range(16), config)
    assert [h["iter"] for h in two.history] == [4, 5] and two.history[-1]["rel"] < rel[-1]
    assert engine.fit(x, spark.range(64), spark.range(16), engine.FitConfig(k=3, max_iter=50, tol=0.5)).history[-1]["iter"] == 2
    assert two.assign("F").count() == 64


def test_large_ids_zero_columns_and_no_nonzero(spark):
    big = 1 << 40
    x = spark.createDataFrame([(big, 1, 2.0)], "i bigint, j bigint, v double")
    o = models.Frames(1)
    state = models.two_factor_cycle(o, x, models.start_state(o, "two_factor", spark.createDataFrame([(big,)], "id bigint"), spark.range(3)))
    assert rows_of(state["G"])[[0, 2]].tolist() == [[0], [0]]
    assert state["F"].first().id == big and rows_of(state["F"])[0, 0] * rows_of(state["G"])[1, 0] == pytest.approx(2.0)
    empty = models.two_factor_g(o, x.limit(0), o.start("F", spark.range(2)), o.start("G", spark.range(2)))
    assert rows_of(empty).tolist() == [[0], [0]]


@pytest.mark.parametrize(("policy", "cells"), [("clip", {(0, 0): 1.0}), ("abs", {(0, 0): 1.0, (0, 1): 2.0}), ("split", {(0, 0): 1.0, (0, 3): 2.0})])
def test_validation(spark, policy, cells):
    x = spark.createDataFrame([(0, 0, 1.0), (0, 1, -2.0)], "i bigint, j bigint, v double")
    assert {(r.i, r.j): r.v for r in baselines.validate(x, policy).collect()} == cells
    with pytest.raises(ValueError, match="negative"):
        baselines.validate(x)
    with pytest.raises(ValueError, match="repeated"):
        baselines.validate(x.where("v > 0").union(x.where("v > 0")))


@pytest.mark.parametrize(("matrix", "g", "f", "rel"), [("supp_part", 1490.306930, 1988.710717, 0.810425), ("nation_brand", 6019.845458, 492.451404, 0.035085)])
def test_golden_sums(spark, matrix, g, f, rel):
    from pathlib import Path

    from nnfactor.sources import tables as t

    sf = "/root/testdata/sf0.01"
    if not Path(sf).exists():
        pytest.skip("no test tables")
    m, o = t.MATRICES[matrix], models.Frames(2, cut=True)
    x = checkpoint(m.build(spark, sf))
    state = models.two_factor_cycle(o, x, models.start_state(o, "two_factor", m.rows(spark, sf), m.cols(spark, sf)))
    assert rows_of(state["G"]).sum() == pytest.approx(g, abs=1e-5) and rows_of(state["F"]).sum() == pytest.approx(f, abs=1e-5)
    got = models.two_factor_error(o, x, state).first().rel
    assert got == pytest.approx(rel, abs=1e-6) or got**0.5 == pytest.approx(rel, abs=1e-6)
