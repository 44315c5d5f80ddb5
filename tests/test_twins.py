"""Counts by classes of twins against the plain ways, on memberships with and without copies."""

import random

import pytest

from quadlets.operators import extras, graph, twins
from quadlets.operators import enumerate as en
from quadlets.plans import counts, measures


def memberships(spark, copies, seed=3):
    rng = random.Random(seed)
    one = sorted({(rng.randrange(9), rng.randrange(14)) for _ in range(34)})
    return spark.createDataFrame([(k, i + 1000 * c) for k, i in one for c in range(copies)] + [(None, 5), (2, None), (99, 77)], "k long, i long").repartition(3)


def edges_of(rows):
    return graph.normalize_edges(extras.co_occurrence(rows, "k", "i"))


@pytest.mark.parametrize("copies, seed", [(1, 3), (1, 4), (2, 3), (5, 4)])
def test_profile(spark, copies, seed):
    rows = memberships(spark, copies, seed)
    got, want = (df.first().asDict() for df in (twins.stats(twins.classes(rows, "k", "i")), measures.graph_stats(edges_of(rows))))
    assert got == want and want["triangles"] > 0


def test_empty_profile(spark):
    rows = spark.createDataFrame([(1, 1), (2, 2)], "k long, i long")
    got = twins.stats(twins.classes(rows, "k", "i")).first()
    assert (got.n, got.m, got.d_max, got.dag_max, got.triangles) == (0, 0, None, None, 0)


def test_copies_add_no_pairs(spark):
    """Ten copies of each item have a hundred times the pairs; the classes and the edges between them stay the same."""
    one, ten = (twins.classes(memberships(spark, n), "k", "i") for n in (1, 10))
    assert ten.edges.count() == one.edges.count()
    assert edges_of(memberships(spark, 10)).count() == ten.sizes.selectExpr("sum(w * deg) div 2").first()[0] > 50 * one.edges.count()


@pytest.mark.parametrize("copies, seed", [(1, 3), (2, 4), (5, 3)])
def test_counts(spark, copies, seed):
    rows = memberships(spark, copies, seed)
    found = {r.gtype: r.n for r in counts.twin_counts(twins.classes(rows, "k", "i")).collect()}
    assert found == {r.gtype: r.n for r in en.graphlets(edges_of(rows), 2, emit="counts").collect()} and all(found[t] for t in ("path", "tailed", "diamond", "k4"))
