"""Counts from key sets alone against the plain ways: with and without twins, at every degree, and on graphs without edges."""

import random

import pytest

from quadlets.operators import egos, extras, graph, twins
from quadlets.operators import enumerate as en
from quadlets.plans import counts, measures


def memberships(spark, copies, seed):
    """Items of uneven numbers of copies; some items are alone with their keys."""
    rng = random.Random(seed)
    one = sorted({(rng.randrange(9), rng.randrange(14)) for _ in range(34)})
    rows = [(k, i + 1000 * c) for k, i in one for c in range(1 + i % copies)]
    return spark.createDataFrame([*rows, *((100 + k, 7) for k in range(80)), *((100 + k, 8) for k in range(70)), (None, 5), (2, None), (99, 77)], "k long, i long").repartition(3)


def edges_of(rows):
    return graph.normalize_edges(extras.co_occurrence(rows, "k", "i"))


@pytest.mark.parametrize("copies, seed", [(1, 3), (3, 4), (5, 3)])
def test_same_as_plain(spark, copies, seed, monkeypatch):
    monkeypatch.setattr(twins, "co_occurrence", None)  # no pair of items is written
    rows = memberships(spark, copies, seed)
    c = twins.classes_or_egos(rows, "k", "i")
    assert isinstance(c, egos.Egos)
    got, want = twins.stats(c).first().asDict(), measures.graph_stats(edges_of(rows)).first().asDict()
    assert got == want and want["triangles"] > 0
    found = {r.gtype: r.n for r in counts.twin_counts(c).collect()}
    assert found == {r.gtype: r.n for r in en.graphlets(edges_of(rows), 2, emit="counts").collect()} and all(found[t] for t in ("path", "tailed", "diamond", "k4"))


def test_without_edges(spark):
    c = twins.classes_or_egos(spark.createDataFrame([(1, 1), (2, 2)], "k long, i long"), "k", "i")
    got = twins.stats(c).first()
    assert (got.n, got.m, got.d_max, got.dag_max, got.triangles) == (0, 0, None, None, 0)
    assert {r.n for r in counts.twin_counts(c).collect()} == {0}


def test_larger_tables_go_by_joins(spark, monkeypatch):
    rows = memberships(spark, 3, 4)
    by_task = twins.stats(twins.classes_or_egos(rows, "k", "i")).first()
    monkeypatch.setattr(egos, "FITS", 10)
    c = twins.classes_or_egos(rows, "k", "i")
    assert isinstance(c, twins.Classes) and twins.stats(c).first() == by_task


def test_small_chunks(spark, monkeypatch):
    """Rows, keys and pairs in several chunks give the same sums."""
    rows = memberships(spark, 5, 4)
    sets = [r for r in rows.where("k is not null and i is not null").distinct().collect()]
    keys = {}
    for k, i in sets:
        keys.setdefault(i, []).append(k)
    import numpy as np

    names = sorted(keys)
    g = egos.Graph(*(np.array(x, np.int64) for x in (names, [1] * len(names), [0] * len(names), [len(keys[i]) for i in names], names, [k for i in names for k in keys[i]])))
    whole = [egos.counts_of(g, u) for u in range(len(names))]
    monkeypatch.setattr(egos, "chunks", lambda n, words: ((lo, min(lo + 3, n)) for lo in range(0, n, 3)))
    monkeypatch.setattr(egos, "POSITIONS", 2)
    assert [egos.counts_of(g, u) for u in range(len(names))] == whole
