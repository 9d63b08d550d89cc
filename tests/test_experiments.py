"""The experiments' inputs and their small runs."""

from nnfactor import experiments
from nnfactor.sources import synthetic


def test_synthetic_density(spark):
    x = synthetic.sparse_matrix(spark, 512, 64, 2**-3)
    assert x.count() == 512 * 8 and x.select("i", "j").distinct().count() == 512 * 8
    thin = synthetic.sparse_matrix(spark, 4096, 64, 2**-8).count()
    assert abs(thin - 4096 / 4) < 150


def test_experiments_run(spark, sf):
    assert {r["matrix"] for r in experiments.e7(spark, sf, 1)} >= {"order_part", "supp_part"}
    assert all(r["chosen_s"] > 0 for r in experiments.e9(spark, sf, 1))
    steps = {r["tag"]: r for r in experiments.e1(spark, sf, 1)}
    assert steps["XtF"]["shuffle_bytes"] > steps["FtF"]["shuffle_bytes"]
