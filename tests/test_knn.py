"""Nearest neighbours against brute force in numpy."""

import numpy as np
import pytest

from quadlets.operators.extras import knn_edges


def brute(rows, k):
    e = np.array([x for _, x in rows], np.float64)
    ids = np.array([i for i, _ in rows])
    u = e / np.sqrt((e * e).sum(1, keepdims=True))
    c = np.round(u @ u.T, 9)
    return {tuple(sorted((int(ids[i]), int(ids[j])))) for i in range(len(ids)) for j in [j for j in np.lexsort((ids, -c[i])) if j != i][:k]}


@pytest.mark.parametrize("bits,least", [(0, 1.0), (4, 0.9), (None, 0.9)])
def test_recall(spark, tiny, bits, least):
    df = spark.read.parquet(f"{tiny}/embeddings.parquet")
    want = brute([(r.vec_id, r.embedding) for r in df.collect()], 3)
    got = {tuple(r) for r in knn_edges(df, 3, bits=bits, block=200).collect()}
    assert len(got & want) >= least * len(want) and (bits != 0 or got == want)


def test_equal_vectors(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [1.0, 2.0, 3.0] if i % 2 else rng.normal(size=3).tolist()) for i in range(60)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    rows = [(r.vec_id, r.embedding) for r in df.collect()]
    assert {tuple(r) for r in knn_edges(df, 3, bits=0, block=10).collect()} == brute(rows, 3)
