"""Folding rows of a stream into a fixed model."""

import numpy as np

from nnfactor.operators import analysis, models
from nnfactor.sources import tables as t
from nnfactor.streaming import windows


def test_fold_in_of_a_stream_equals_the_batch(spark, sf):
    names = spark.createDataFrame(list(enumerate(t.EVENT_TYPES)), "id bigint, name string")
    g = models.Frames(2).start("G", names).join(names, "id")
    seen = []
    query = windows.fold_in_stream(windows.events(spark, sf), g, lambda f, n: seen.append(sorted(map(tuple, f.collect())))).trigger(availableNow=True).start()
    query.awaitTermination()
    x = t.user_type(spark, sf)
    from pyspark.sql import functions as F

    want = analysis.fold_in(models.Frames(2), x, x.select(F.col("i").alias("id")).distinct(), g.select("id", "f0", "f1"), 5)
    assert np.allclose(seen[0], sorted(map(tuple, want.collect())))
