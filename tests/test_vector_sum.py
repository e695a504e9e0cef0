"""Sums of vectors of 4-byte floats are rounded as in the SQL, in 4-byte floats too."""

import numpy as np

from hubsplit.workloads import REGISTRY


def test_single_precision(spark, tmp_path):
    x = 0.0025  # times 1000: 2.5 in 4-byte floats, just below in 8-byte ones
    assert float(np.float32(x) * np.float32(1000)) == 2.5 > float(np.float32(x)) * 1000
    spark.createDataFrame([(1, [x, 0.25], 3)], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert sorted(map(tuple, REGISTRY["agg_vector_sum"][0](spark, str(tmp_path)).collect())) == [(3, 0, 3), (3, 1, 250)]
