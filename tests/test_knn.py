import numpy as np

from streamtruss.sources import streams


def test_neighbours_over_several_blocks(spark, tmp_path):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(300, 6)).astype("float32")
    spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # keys meet by their hashes, not by chance
    try:
        got = {(r.src, r.dst) for r in streams.knn(spark, str(tmp_path), block=64).collect()}
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    u = x.astype("float64")
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    cos = np.round(u @ u.T, 6)
    np.fill_diagonal(cos, -9)
    ids = np.arange(300)
    assert got == {(i, int(j)) for i in ids for j in np.lexsort((ids, -cos[i]))[:8]}
