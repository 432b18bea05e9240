"""Similar vectors, against all cosines at once."""

import numpy as np

from pathfold.sources import graphs as G


def test_vectors_travel_as_they_are_stored(spark, tmp_path):
    """every copy of a vector was shuffled as doubles."""
    x = np.random.default_rng(2).normal(size=(60, 8)).astype(np.float32)
    spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    found = G.similar(spark, str(tmp_path), block=16)
    assert "as double" not in found._jdf.queryExecution().toString()
    y = x.astype(np.float64)
    y /= np.linalg.norm(y, axis=1, keepdims=True)
    c = y @ y.T
    assert {(r.src, r.dst): r.label for r in found.collect()} == {(i, j): int(np.floor(c[i, j] * 1000)) for i in range(60) for j in range(60) if i != j and c[i, j] >= 0.35}
