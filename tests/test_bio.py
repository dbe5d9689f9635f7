"""Nearest vectors by blocks against brute force."""

import random

import numpy as np

from semipath import views


def test_nearest_vectors_of_a_table_beyond_one_block(spark, tmp_path, monkeypatch):
    rng = random.Random(3)
    rows = [(i, [rng.randint(-2, 2) / 10 for _ in range(3)]) for i in range(40)]  # many ties
    spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    monkeypatch.setattr(views, "BLOCK", 16)
    got = sorted(tuple(r) for r in views.bio(spark, str(tmp_path)).edges.collect())
    whole = {i: [round(x * 10000) for x in v] for i, v in rows}
    want = []
    for i, v in whole.items():
        near = sorted((sum((a - b) ** 2 for a, b in zip(v, w)), j) for j, w in whole.items() if j != i)[:3]
        want += [(i, j, 1 + d % 3000) for d, j in near]
    assert got == sorted(want)


def test_distances_stay_exact_for_large_components():
    big = np.array([[1 << 28, 0], [(1 << 28) + 1, 3]], np.int64)
    src, dst, d = views.nearest(big, np.array([1, 2]), big, np.array([1, 2]), 3)
    assert list(zip(src.tolist(), dst.tolist(), d.tolist())) == [(1, 2, 10), (2, 1, 10)]
