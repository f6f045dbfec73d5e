"""Counted vector pairs equal listed ones."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from rulesieve.operators import pair_models as M


@pytest.mark.parametrize("block", [7, 8192])
def test_counted_vector_pairs_equal_listed_ones(spark, monkeypatch, block):
    monkeypatch.setattr(M, "BLOCK_VECTORS", block)
    monkeypatch.setattr(M, "ROWS_AT_ONCE", 5)
    rng = np.random.default_rng(3)
    rows = [(i, i % 3 if i % 11 else None, rng.normal(size=4).tolist()) for i in range(90)]
    rows += [(3, 0, [1.0, 2.0, 0.5, 0.0]), (100, 0, None), (101, 0, [0.0] * 4), (102, 0, [1.0, None, 0.0, 0.0]), (103, 0, [1.0, 2.0]), (None, 0, [1.0] * 4), (104, 0, [float("nan"), 1.0, 1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, label int, embedding array<double>")
    want = M.vector_pairs(df, 0.4).agg(F.count("*").alias("supp")).first().supp
    assert M.count_vector_pairs(df, 0.4).first().supp == want > 100
