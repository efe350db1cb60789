import numpy as np
import pytest

from graphpush.graph import build as B


@pytest.mark.parametrize("splits", [1, 5])
def test_knn_blocks_against_all_pairs(spark, tmp_path, monkeypatch, splits):
    monkeypatch.setattr(B, "KNN_SPLITS", splits, raising=False)
    monkeypatch.setattr(B, "KNN_BLOCK", 30, raising=False)
    x = np.random.default_rng(1).standard_normal((90, 6))
    x[7] = x[3]
    rows = [(i * 3, [float(v) for v in x[i]]) for i in range(90)] + [(1000, None), (1001, [0.0] * 6)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    s = np.round(x @ x.T, 12)
    np.fill_diagonal(s, -np.inf)
    want = {}
    for a in range(90):
        for b in sorted(range(90), key=lambda b: (-s[a, b], b))[:4]:
            if s[a, b] > 0:
                want[a * 12, b * 12] = want[b * 12, a * 12] = s[a, b]
    got = {(r.src, r.dst): r.w for r in B.embedding_knn(spark, str(tmp_path), 4).collect()}
    assert got.keys() == want.keys() and all(abs(got[p] - want[p]) < 1e-9 for p in want)


def test_knn_takes_more_vectors_than_one_worker_held(spark, tmp_path, monkeypatch):
    n = 50_001
    df = spark.range(n).selectExpr("id AS vec_id", "array(CAST(cos(id * 1e-4) AS DOUBLE), CAST(sin(id * 1e-4) AS DOUBLE)) AS embedding")
    df.write.parquet(f"{tmp_path}/embeddings.parquet")
    got = B.embedding_knn(spark, str(tmp_path), 1)
    assert got.select("src").distinct().count() == n
