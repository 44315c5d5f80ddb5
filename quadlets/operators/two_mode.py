"""Graphlets of weighted two-mode graphs by their products, counted without making them.

A graph whose edges join two kinds of vertices has no triangles, so its four-vertex graphlets are paths, stars and squares.
Stars are triples of a centre's weights. A path is a middle edge with an edge at each end, unless the ends meet in a square;
squares are pairs of two-edge paths between the same two vertices. In each case the last factor of a product is looked up in
sorted weights, so the work follows the pairs of factors before it, and tasks hold a share of the arcs.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.operators import graph, relational
from quadlets.schemas import N_EDGES, TYPES
from quadlets.sources.shared import written

#: Arcs of a task, and pairs that are worked on at once.
SHARE, BLOCK = 200_000, 2_000_000
DIGEST = "gtype string, gamma int, n long, total double"


class Weights:
    """Weights in groups, sorted within each; `at_least` counts a group's weights from a bound up."""

    def __init__(self, group: np.ndarray, weight: np.ndarray, most: int) -> None:
        self.width = most + 2
        self.keys = np.sort(group * self.width + weight)

    def at_least(self, group: np.ndarray, bound: np.ndarray) -> np.ndarray:
        low = group * self.width + np.minimum(bound, self.width - 1)
        return np.searchsorted(self.keys, (group + 1) * self.width) - np.searchsorted(self.keys, low)


def bound_of(gamma: int, edges: int, part: np.ndarray) -> np.ndarray:
    """The least factor that lifts `part` to the threshold (per mille) for a product of so many edges."""
    return -(-gamma * 1000 ** (edges - 1) // part)


def numbers(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct keys, and each key's number among them."""
    return np.unique(key, return_inverse=True)


def digest(rows: list[tuple]) -> pa.Table:
    return pa.table({"gtype": pa.array([r[0] for r in rows], pa.string()), "gamma": pa.array([r[1] for r in rows], pa.int32()), "n": pa.array([int(r[2]) for r in rows], pa.int64()), "total": pa.array([float(r[3]) for r in rows])})


def stars(group: np.ndarray, weight: np.ndarray, gammas: list[int]) -> list[tuple]:
    """Triples of each group's weights: equal weights are taken together, so a hub costs at most the pairs of 1000 weights."""
    every = Weights(group, weight, 1000)
    cell, times = np.unique(group * 1001 + weight, return_counts=True)
    g, w = cell // 1001, cell % 1001
    after = np.searchsorted(g, g, side="right") - np.arange(len(g))  # pairs (i, j >= i) of a group's different weights
    found = {x: 0 for x in gammas}
    stop, lo = np.cumsum(after), 0
    while lo < len(g):
        hi = max(lo + 1, int(np.searchsorted(stop, (stop[lo - 1] if lo else 0) + BLOCK, side="right")))
        i = np.repeat(np.arange(lo, hi), after[lo:hi])
        j = i + np.arange(len(i)) - np.repeat(stop[lo:hi] - after[lo:hi] - (stop[lo - 1] if lo else 0), after[lo:hi])
        pairs = times[i] * times[j] * np.where(i == j, 1, 2)
        for x in gammas:
            found[x] += int((pairs * every.at_least(g[i], bound_of(x, 3, w[i] * w[j]))).sum())
        lo = hi
    for x in gammas:  # ordered triples, less those that take an item twice or three times
        twice, thrice = int((times * every.at_least(g, bound_of(x, 3, w * w))).sum()), int(times[w**3 >= x * 1000**2].sum())
        found[x] = (found[x] - 3 * twice + 2 * thrice) // 6
    s1, s2, s3 = (np.bincount(group, weight.astype(float) ** k) for k in (1, 2, 3))
    return [("star", x, n, 0) for x, n in found.items()] + [("star", None, 0, (s1**3 - 3 * s1 * s2 + 2 * s3).sum() / 6)]


def third_edges(group: np.ndarray, weight: np.ndarray, asked: np.ndarray, middle: np.ndarray, two: np.ndarray, gammas: list[int]) -> list[tuple]:
    """Paths by two of their edges, the middle one among them, and the vertex from which the third goes on."""
    every, whole = Weights(group, weight, 1000), np.bincount(group, weight.astype(float))
    out = []
    for x in gammas:
        need = bound_of(x, 3, two)
        out.append(("path", x, (every.at_least(asked, need) - (middle >= need)).sum(), 0))
    return [*out, ("path", None, 0, (two * (whole[asked] - middle)).sum())]


def squares(group: np.ndarray, x1: np.ndarray, x2: np.ndarray, gammas: list[int]) -> list[tuple]:
    """Pairs of two-edge paths (x1, x2) of a group; and, to be taken off, the four paths along each square."""
    p = x1 * x2
    order = np.lexsort((p, group))
    group, x1, x2, p = group[order], x1[order], x2[order], p[order]
    both = Weights(group, p, 10**6)  # sorted as p is
    ends = np.searchsorted(group, group, side="right")
    out = []
    for x in gammas:
        n = np.minimum(both.at_least(group, bound_of(x, 4, p)), ends - np.arange(len(p)) - 1)
        out.append(("square", x, n.sum(), 0))
    total, sq = np.bincount(group, p.astype(float)), np.bincount(group, p.astype(float) ** 2)
    out.append(("square", None, 0, (total**2 - sq).sum() / 2))
    for third in (x1, x2):
        one, whole = Weights(group, third, 1000), np.bincount(group, third.astype(float))
        for x in gammas:
            need = bound_of(x, 3, p)
            out.append(("path", x, -(one.at_least(group, need) - (third >= need)).sum(), 0))
        out.append(("path", None, 0, -(p * (whole[group] - third)).sum()))
    return out


def digests(edges: DataFrame, gammas: Iterable[int] = ()) -> DataFrame:
    """gtype, gamma, n (graphlets whose product is at least gamma per mille), and with a null gamma total, the sum of their
    probabilities; edges have pk, and no triangle (as those between two kinds of vertices)."""
    gammas = list(gammas)
    edges = written(edges, "weighted-edges")
    n = max(4, 2 * edges.count() // SHARE)
    up = written(relational.dag(edges), "arcs")
    arcs = graph.symmetrize(up)
    ask = up.select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("kb").alias("kv"), F.col("pk").cast("long").alias("mid"))
    more = ask.join(arcs.select(F.col("a").alias("u"), F.col("b").alias("w"), F.col("kb").alias("kw"), F.col("pk").cast("long").alias("pw")), "u").where("v != w")
    bucket = lambda *c: F.pmod(F.xxhash64(*c), F.lit(n)).cast("int")

    def around(held: pa.Table, asked: pa.Table) -> pa.Table:
        num = lambda t, c: t.column(c).to_numpy().astype(np.int64)
        ids, group = numbers(num(held, "v"))
        weight, mid = num(held, "w"), num(asked, "mid")
        rows = stars(group, weight, gammas) + third_edges(group, weight, np.searchsorted(ids, num(asked, "v")), mid, mid * num(asked, "pw"), gammas)
        return digest(rows)

    def opposite(table: pa.Table) -> pa.Table:
        v, w, mid, pw = (table.column(c).to_numpy().astype(np.int64) for c in ("v", "w", "mid", "pw"))
        order = np.lexsort((w, v))
        v, w = v[order], w[order]
        group = np.cumsum(np.append(False, (v[1:] != v[:-1]) | (w[1:] != w[:-1])))
        return digest(squares(group, mid[order], pw[order], gammas))

    held = arcs.select(F.col("a").alias("v"), F.col("pk").cast("long").alias("w"), bucket("a").alias("bucket")).groupBy("bucket")
    one = held.cogroup(more.select("v", "mid", "pw", bucket("v").alias("bucket")).groupBy("bucket")).applyInArrow(around, DIGEST)
    two = more.where("kw < kv").select("v", "w", "mid", "pw", bucket("v", "w").alias("bucket")).groupBy("bucket").applyInArrow(opposite, DIGEST)
    found = one.unionByName(two).groupBy("gtype", "gamma").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
    scale = F.coalesce(*(F.when(F.col("gtype") == t, F.lit(1000.0**N_EDGES[t])) for t in TYPES))
    grid = edges.sparkSession.createDataFrame([(t, g) for t in TYPES for g in [*gammas, None]], "gtype string, gamma int")
    full = F.broadcast(grid).withColumnsRenamed({"gtype": "t", "gamma": "g"}).join(found, (F.col("t") == F.col("gtype")) & F.col("g").eqNullSafe(F.col("gamma")), "left")
    return full.select(F.col("t").alias("gtype"), F.col("g").alias("gamma"), F.coalesce("n", F.lit(0)).alias("n"), F.coalesce(F.col("total") / scale, F.lit(0.0)).alias("total"))
