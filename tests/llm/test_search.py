"""Vector searches against brute force."""

import numpy as np
import pytest

from treegrow.llm import anisotropic, pivots


@pytest.fixture(scope="module")
def vectors(spark):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(600, 16)).astype(np.float32)
    x[300:330] = x[3]
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)]
    rows += [(1000, None, 0), (1100, [], 0), (1200, [1.0] * 15 + [None], 0), (1300, [float("nan")] * 16, 0), (1400, [float("inf")] * 16, 0), (1500, [1.0, 2.0], 0), (100, x[100].tolist(), 0), (1600, [0.0] * 16, 0)]
    return x, spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int").cache()


def test_exact_products(spark, vectors):
    x, df = vectors
    z = np.floor(1024 * x.astype(float)).astype(int)
    z = {**dict(enumerate(z)), 1600: np.zeros(16, int)}
    got = {}
    for r in pivots.top_products(df).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert sorted(got) == [0, 100, 200, 300, 400, 500, 1600]
    for q, rows in got.items():
        want = sorted(((-int(z[q] @ z[v]), v) for v in z if v != q))[:10]
        assert [(k + 1, v, -s) for k, (s, v) in enumerate(want)] == sorted(rows)


def test_nearest(spark, vectors):
    x, df = vectors
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    hit = total = 0
    for q in range(0, 600, 50):
        s = u @ u[q]
        want = [v for v in np.lexsort((np.arange(600), -s.round(12))) if v != q][:5]
        got = [r["vec_id"] for r in near(df) if r["query_id"] == q]
        hit, total = hit + len(set(want) & set(got)), total + 5
    assert hit / total >= 0.9
    assert all(r["query_id"] != 1600 and r["vec_id"] != 1600 for r in near(df))


_near = []


def near(df):
    if not _near:
        _near.extend(anisotropic.search(df).collect())
    return _near


def test_empty_tables(spark):
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert pivots.top_products(none).count() == 0 and anisotropic.search(none).count() == 0
    two = spark.createDataFrame([(0, [1.0, 2.0, 3.0]), (7, [2.0, 1.0, 0.5])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in pivots.top_products(two).select("query_id", "rank", "vec_id").collect()] == [(0, 1, 7)]
    assert anisotropic.search(two).count() == 1
