"""What the color-tuple plan is compared with: brute force, earlier partition schemes, a pattern matcher, one type a run."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import reduce
from itertools import combinations, permutations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.functions.native import graphlet_type
from quadlets.operators import graph, kernels
from quadlets.operators.enumerate import NAMES, graphlets, local_graph, tagged_arcs
from quadlets.schemas import PAIRS, PATTERN_EDGES, TYPES


def brute_force(edges: DataFrame) -> DataFrame:
    """gtype, vs by testing every set of four vertices: for toy graphs only (n**4)."""
    v = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    a, b, c, d = (v.select(F.col("v").alias(x)) for x in "abcd")
    sets = a.join(b, F.col("a") < F.col("b")).join(c, F.col("b") < F.col("c")).join(d, F.col("c") < F.col("d")).select(F.array(*"abcd").alias("vs"))
    ends = sets.select("vs", F.explode(F.array(*(F.struct(F.lit(1 << k).alias("bit"), F.col("vs")[i].alias("src"), F.col("vs")[j].alias("dst")) for k, (i, j) in enumerate(PAIRS)))).alias("e")).select("vs", "e.*")
    mask = ends.join(edges.select("src", "dst"), ["src", "dst"], "left_semi").groupBy("vs").agg(F.sum("bit").cast("int").alias("mask"))
    return mask.select(graphlet_type(F.col("mask")).alias("gtype"), "vs").where("gtype is not null")


def one_type_at_a_time(edges: DataFrame, rho: int = 4, **options) -> DataFrame:
    """Counts from six runs, one per type: the cost that one pass over all types saves."""
    return reduce(DataFrame.unionByName, [graphlets(edges, rho, (t,), "counts", **options) for t in TYPES])


def group_catalogue(rho: int, k: int = 4) -> list[tuple[int, ...]]:
    """Colour groups of 3 .. k colours."""
    return sorted(c for size in range(min(k - 1, rho), min(k, rho) + 1) for c in combinations(range(rho), size))


def sub_problems(rho: int, k: int) -> int:
    """Sub-problems of the scheme as described: colour sets of every size up to k."""
    return sum(1 for size in range(1, min(k, rho) + 1) for _ in combinations(range(rho), size))


def group_owner(colors: tuple[int, ...], rho: int, k: int = 4) -> tuple[int, ...]:
    """The group that owns a colour set: itself, or the set filled up to k - 1 colours with the least free ones."""
    if len(colors) >= min(k - 1, rho):
        return colors
    free = [c for c in range(rho) if c not in colors]
    return tuple(sorted((*colors, *free[: min(k - 1, rho) - len(colors)])))


def group_partition(edges: DataFrame, rho: int = 4, kernel: str = "quads", mode: str = "raw", pattern: str = "k4", coloring: str = "hash") -> DataFrame:
    """The group-partition baseline: gtype, vs, group_id of everything its groups emit.

    Groups of three colours read their same-colour arcs, groups of four do not. raw: as emitted, with repeats and,
    for all types, wrong types (four-colour groups miss same-colour arcs); guarded: without wrong types, checked
    against all edges; owned: only what the group owns, checked: each graphlet once. kernel: quads (all types), k4, or
    matcher (non-induced copies of `pattern`).
    """
    if mode not in ("raw", "guarded", "owned"):
        raise ValueError(f"unknown mode: {mode}")
    groups = group_catalogue(rho)
    rows = [(i, a, b) for i, g in enumerate(groups) for a in g for b in g if a != b or len(g) < 4]
    cat = edges.sparkSession.createDataFrame(rows, "task_id long, ca int, cb int")
    dealt = tagged_arcs(edges, rho, coloring, directed=kernel == "k4").join(F.broadcast(cat), ["ca", "cb"]).groupBy("task_id")
    owned = mode == "owned"

    def run(key: tuple, table: pa.Table) -> pa.Table:
        g, me = local_graph(table), key[0].as_py()
        if kernel == "quads":
            blocks = [(f.code, np.stack([f.u, f.v, f.w, f.z])) for f in kernels.quads(g)]
        elif kernel == "k4":
            blocks = [(np.full(r.shape[1], kernels.CODE["k4"]), r) for r, _ in kernels.cliques(g, 4)]
        else:
            blocks = [(np.full(r.shape[1], kernels.CODE[pattern]), r) for r in match_local(g, PATTERN_EDGES[pattern])]
        code = np.concatenate([b[0] for b in blocks]) if blocks else np.zeros(0, np.int64)
        rank = np.concatenate([b[1] for b in blocks], 1) if blocks else np.zeros((4, 0), np.int64)
        if owned and len(code):
            colors = g.colors[rank].T
            mine = np.array([groups[me] == group_owner(tuple(sorted(set(c))), rho) for c in colors.tolist()], bool)
            code, rank = code[mine], rank[:, mine]
        ids = g.ids[rank] if kernel == "matcher" else np.sort(g.ids[rank], 0)
        return pa.table({"gtype": pa.array(NAMES[code], pa.string()), "vs": pa.ListArray.from_arrays(pa.array(np.arange(0, ids.size + 1, 4, dtype=np.int32)), pa.array(ids.T.ravel().astype(np.int64))), "group_id": pa.array([me] * len(code), pa.int64())})

    out = dealt.applyInArrow(run, "gtype string, vs array<long>, group_id long")
    return out if mode == "raw" or kernel == "matcher" else right_types(out, edges)


def right_types(graphlets_: DataFrame, edges: DataFrame) -> DataFrame:
    """Emissions (gtype, vs, ...) whose type is that of the vertices' induced subgraph in the whole graph."""
    sets = graphlets_.select("vs").distinct()
    ends = sets.select("vs", F.explode(F.array(*(F.struct(F.lit(1 << k).alias("bit"), F.col("vs")[i].alias("src"), F.col("vs")[j].alias("dst")) for k, (i, j) in enumerate(PAIRS)))).alias("e")).select("vs", "e.*")
    mask = ends.join(edges.select("src", "dst"), ["src", "dst"], "left_semi").groupBy("vs").agg(F.sum("bit").cast("int").alias("mask"))
    return graphlets_.join(mask.select("vs", graphlet_type(F.col("mask")).alias("gtype")), ["vs", "gtype"], "left_semi").select(*graphlets_.columns)


def triangle_partition(edges: DataFrame, rho: int = 4, directed: bool = True, coloring: str = "mod") -> DataFrame:
    """vs of all triangles by the earlier scheme: colour triples as tasks.

    directed: arcs carry the colours of their ordered ends and a triple (i, j, k) is one sub-problem; undirected: a
    task takes all edges between its three colours and owns what group_owner gives it.
    """
    if directed:
        d = tagged_arcs(edges, rho, coloring, directed=True)
        x = d.select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("ca").alias("i"), F.col("cb").alias("j"))
        y = d.select(F.col("b").alias("v2"), F.col("a").alias("u2"), F.col("cb").alias("k"), F.col("ca").alias("i2"), F.col("db").alias("d2"))
        z = d.select(F.col("a").alias("v"), F.col("b").alias("v2"), F.col("ca").alias("j"), F.col("cb").alias("k"))
        # the sub-problem is the triple of colours: every join has its colours among the keys
        return x.join(z, ["v", "j"]).join(y.select(F.col("u2").alias("u"), "v2", F.col("i2").alias("i"), "k"), ["u", "v2", "i", "k"]).select(F.array_sort(F.array("u", "v", "v2")).alias("vs"))
    groups = [c for size in (min(2, rho), min(3, rho)) for c in combinations(range(rho), size)]
    groups = sorted(set(groups))
    cat = edges.sparkSession.createDataFrame([(i, a, b) for i, g in enumerate(groups) for a in g for b in g if a != b or len(g) < 3], "task_id long, ca int, cb int")
    dealt = tagged_arcs(edges, rho, coloring, directed=True).join(F.broadcast(cat), ["ca", "cb"]).groupBy("task_id")

    def run(key: tuple, table: pa.Table) -> pa.Table:
        g, out = local_graph(table), []
        for r, _ in kernels.cliques(g, 3):
            mine = np.array([groups[key[0].as_py()] == group_owner(tuple(sorted(set(c))), rho, 3) for c in g.colors[r].T.tolist()], bool)
            out.append(np.sort(g.ids[r[:, mine]], 0))
        ids = np.concatenate(out, 1) if out else np.zeros((3, 0), np.int64)
        return pa.table({"vs": pa.ListArray.from_arrays(pa.array(np.arange(0, ids.size + 1, 3, dtype=np.int32)), pa.array(ids.T.ravel().astype(np.int64)))})

    return dealt.applyInArrow(run, "vs array<long>")


@dataclass(frozen=True)
class Pattern:
    """A connected query graph of up to five vertices."""

    n: int
    edges: tuple[tuple[int, int], ...]

    @classmethod
    def named(cls, name: str) -> Pattern:
        return cls(4, PATTERN_EDGES[name])

    def automorphisms(self) -> list[tuple[int, ...]]:
        own = {frozenset(e) for e in self.edges}
        return [p for p in permutations(range(self.n)) if {frozenset((p[a], p[b])) for a, b in self.edges} == own]

    def constraints(self) -> list[tuple[int, int]]:
        """Pairs (i, j) with id(i) < id(j) that leave one of each copy's symmetric matches: orbits fixed one by one."""
        group, out = self.automorphisms(), []
        for i in range(self.n):
            orbit = {p[i] for p in group}
            out += [(i, j) for j in sorted(orbit) if j != i]
            group = [p for p in group if p[i] == i]
        return out

    def order(self) -> list[int]:
        """The most constrained vertex first, then always one with the most matched neighbours."""
        near = {i: {b if a == i else a for a, b in self.edges if i in (a, b)} for i in range(self.n)}
        out = [max(range(self.n), key=lambda i: (len(near[i]), -i))]
        while len(out) < self.n:
            out.append(max((i for i in range(self.n) if i not in out), key=lambda i: (len(near[i] & set(out)), len(near[i]), -i)))
        return out


def match(edges: DataFrame, pattern: Pattern, induced: bool = False) -> DataFrame:
    """m0 .. m(n-1): one row per copy of the pattern, as a chain of joins; symmetry is broken by order constraints."""
    arcs = graph.arcs_of(edges).select("a", "b")
    near = {frozenset(e) for e in pattern.edges}
    order, rules = pattern.order(), pattern.constraints()
    df, done = arcs.select(F.col("a").alias(f"m{order[0]}")).distinct(), [order[0]]
    for i in order[1:]:
        known = [j for j in done if frozenset((i, j)) in near]
        df = df.join(arcs.select(F.col("a").alias(f"m{known[0]}"), F.col("b").alias(f"m{i}")), f"m{known[0]}")
        for a, b in rules:
            if i in (a, b) and (a in done or b in done) and (a in done or a == i) and (b in done or b == i):
                df = df.where(F.col(f"m{a}") < F.col(f"m{b}"))
        for j in done:
            df = df.where(F.col(f"m{i}") != F.col(f"m{j}"))
        for j in known[1:]:
            df = df.join(arcs.select(F.col("a").alias(f"m{j}"), F.col("b").alias(f"m{i}")), [f"m{j}", f"m{i}"], "left_semi")
        if induced:
            for j in done:
                if frozenset((i, j)) not in near:
                    df = df.join(arcs.select(F.col("a").alias(f"m{j}"), F.col("b").alias(f"m{i}")), [f"m{j}", f"m{i}"], "left_anti")
        done.append(i)
    return df.select(*(f"m{i}" for i in range(pattern.n)))


def match_local(g: kernels.LocalGraph, edges: Iterable[tuple[int, int]]) -> list[np.ndarray]:
    """Copies of a four-vertex pattern in a local graph with both directions: backtracking by whole columns."""
    pattern = Pattern(4, tuple(edges))
    near = {frozenset(e) for e in pattern.edges}
    order, rules = pattern.order(), pattern.constraints()
    n = max(len(g.ids), 1)
    keys = np.repeat(np.arange(len(g.ids)), np.diff(g.start)) * n + g.nbr
    out: list[np.ndarray] = []

    def grow(cols: dict[int, np.ndarray], left: list[int]) -> None:
        if not left:
            out.append(np.stack([cols[i] for i in range(4)]))
            return
        i = left[0]
        known = [j for j in cols if frozenset((i, j)) in near]
        for s in kernels.slices(g.degree(cols[known[0]])):
            owner, z, _ = g.lists(cols[known[0]][s])
            rows = {j: c[s][owner] for j, c in cols.items()}
            keep = np.ones(len(z), bool)
            for j, c in rows.items():
                keep &= c != z
            for a, b in rules:
                if i in (a, b) and (a == i or a in rows) and (b == i or b in rows):
                    keep &= g.ids[z if a == i else rows[a]] < g.ids[z if b == i else rows[b]]
            for j in known[1:]:
                key = rows[j] * n + z
                at = np.minimum(np.searchsorted(keys, key), max(len(keys) - 1, 0))
                keep &= keys[at] == key
            grow({j: c[keep] for j, c in rows.items()} | {i: z[keep]}, left[1:])

    grow({order[0]: np.arange(len(g.ids))}, order[1:])
    return out


def duplicates(emitted: DataFrame) -> DataFrame:
    """gtype, emitted, unique, duplicate_pct of raw emissions."""
    n = emitted.groupBy("gtype", "vs").agg(F.count("*").alias("c"))
    return n.groupBy("gtype").agg(F.sum("c").alias("emitted"), F.count("*").alias("unique")).withColumn("duplicate_pct", F.round(100 * (F.col("emitted") - F.col("unique")) / F.col("unique"), 4))
