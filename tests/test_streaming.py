"""Streams over replayed files give what the batch engine gives."""

import pytest
from pyspark.sql import functions as F

from quadlets.streaming import events as st


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events") / "in")
    rows = [(i, f"2024-01-01 00:{m:02d}:00", u, "purchase", 1.0, "{}") for i, (m, u) in enumerate([(0, 1), (1, 2), (2, 3), (3, 4), (12, 1), (13, 2), (14, 5), (25, 9), (50, 9)])]
    df = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp"))
    df.coalesce(1).write.parquet(path)
    return path


def test_tumbling_edges_and_window_graphlets(spark, folder, tmp_path):
    edges = st.event_edges(st.events(spark, folder, "1 minute"))
    got = st.replay(spark, edges, "tumbling_edges")
    pairs = {(r.start.minute, r.src, r.dst) for r in got.collect()}
    assert {p for p in pairs if p[0] == 0} == {(0, a, b) for a in range(1, 5) for b in range(a + 1, 5)}
    seen = []
    st.window_graphlets(st.event_edges(st.events(spark, folder, "1 minute")), lambda df, i: seen.extend(df.where("n > 0").collect()), str(tmp_path / "cp"))
    assert [(r.gtype, r.n) for r in seen] == [("k4", 1)]


def test_incremental_counts(spark, tmp_path):
    rows = [(w, a, b) for w in (0, 1) for a in range(1, 5) for b in range(a + 1, 5) if w == 0 or (a, b) != (1, 2)]
    df = spark.createDataFrame(rows, "start long, src long, dst long")
    df.coalesce(1).write.parquet(str(tmp_path / "edges"))
    stream = spark.readStream.schema(df.schema).parquet(str(tmp_path / "edges"))
    got = st.replay(spark, st.incremental_counts(stream), "inc_counts", "update").where("n > 0").collect()
    assert {(r.start, r.gtype, r.n) for r in got} == {(0, "k4", 1), (1, "diamond", 1)}


def test_add_edge_matches_batch():
    import numpy as np

    from tests.test_kernels import brute, random_graph

    for seed in range(20):
        edges = random_graph(seed)
        np.random.default_rng(seed).shuffle(edges)
        adjacent, counts = {}, {}
        for a, b in edges:
            st.add_edge(adjacent, counts, a, b)
        want = list(brute(edges).values())
        assert {t: n for t, n in counts.items() if n} == {t: want.count(t) for t in set(want)}
