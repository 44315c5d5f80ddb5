"""Serial kernels over the arcs of one task, in numpy; each works on blocks of base shapes, so memory has a bound.

Vertices become local ranks in the total order, so all order guards compare integers. Candidates for a further vertex
come from the neighbour lists of the base's vertices, tagged by whose list it was; sorting brings a candidate's tags
together, and the combined tags say which base vertices it is adjacent to.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np

from quadlets.schemas import N_EDGES, TYPES

CODE = {t: i for i, t in enumerate(TYPES)}
BLOCK = 3_000_000
TRIANGLE, CENTER, END = 3, 1, 2


@dataclass
class LocalGraph:
    """ids and colours by rank; CSR of neighbours in rank order, with per-mille edge weights (0: weak, only blocks)."""

    ids: np.ndarray
    colors: np.ndarray
    start: np.ndarray
    nbr: np.ndarray
    weight: np.ndarray
    weighted: bool = False
    counters: dict[str, int] = field(default_factory=lambda: {"base_visits": 0, "candidates": 0, "emitted": 0})

    @classmethod
    def build(cls, a: np.ndarray, b: np.ndarray, da: np.ndarray, db: np.ndarray, ca: np.ndarray | None = None, cb: np.ndarray | None = None, weight: np.ndarray | None = None) -> LocalGraph:
        """From arcs a -> b (for the quad kernels in both directions) and the global order's first keys of their ends."""
        every, deg = np.concatenate([a, b]), np.concatenate([da, db])
        col = np.concatenate([ca, cb]) if ca is not None else np.zeros(len(every), np.int64)
        order = np.lexsort((every, deg))
        first = np.flatnonzero(np.append(True, (every[order[1:]] != every[order[:-1]]))) if len(order) else np.zeros(0, np.int64)
        rank_sorted = np.cumsum(np.append(True, every[order[1:]] != every[order[:-1]])) - 1 if len(order) else first
        rank = np.empty(len(every), np.int64)
        rank[order] = rank_sorted
        ids, colors = every[order[first]], col[order[first]]
        ra, rb = rank[: len(a)], rank[len(a) :]
        arc = np.lexsort((rb, ra))
        start = np.zeros(len(ids) + 1, np.int64)
        np.cumsum(np.bincount(ra, minlength=len(ids)), out=start[1:])
        w = np.full(len(a), 1000, np.int64) if weight is None else weight.astype(np.int64)
        return cls(ids, colors, start, rb[arc], w[arc], weight is not None)

    def degree(self, v: np.ndarray) -> np.ndarray:
        return self.start[v + 1] - self.start[v]

    def lists(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Owner (index into v), neighbour and weight of all neighbours of the vertices v."""
        size = self.degree(v)
        total = int(size.sum())
        owner = np.repeat(np.arange(len(v)), size)
        at = np.arange(total) - np.repeat(np.cumsum(size) - size, size) + np.repeat(self.start[v], size)
        return owner, self.nbr[at], self.weight[at]


def slices(cost: np.ndarray, limit: int = BLOCK) -> Iterator[slice]:
    """Consecutive ranges whose cost stays about the limit; a single costly item is a range of its own."""
    total = np.cumsum(cost)
    lo = 0
    while lo < len(cost):
        hi = max(lo + 1, int(np.searchsorted(total, (total[lo - 1] if lo else 0) + limit, side="right")))
        yield slice(lo, hi)
        lo = hi


def tagged(g: LocalGraph, base: list[tuple[np.ndarray, int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For bases given as columns (vertex, tag): base index, candidate, combined tags, product of the present weights."""
    n = max(len(g.ids), 1)
    parts = []
    for v, tag in base:
        owner, z, w = g.lists(v)
        parts.append(((owner * n + z) * 8 + tag, w))
    key, weight = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    g.counters["candidates"] += len(key)
    if not g.weighted:
        key.sort()
        cell = key >> 3
        first = np.flatnonzero(np.append(True, cell[1:] != cell[:-1])) if len(key) else np.zeros(0, np.int64)
        tags = np.bitwise_or.reduceat(key & 7, first) if len(first) else key
        prod = np.full(len(first), -1, np.int64)
    else:
        order = np.argsort(key, kind="stable")
        key, weight = key[order], weight[order]
        cell = key >> 3
        first = np.flatnonzero(np.append(True, cell[1:] != cell[:-1])) if len(key) else np.zeros(0, np.int64)
        tags = np.bitwise_or.reduceat(key & 7, first) if len(first) else key
        prod = np.multiply.reduceat(weight, first) if len(first) else weight
    cell = cell[first]
    return cell // n, cell % n, tags, prod


ONES = np.array([0, 1, 1, 2, 1, 2, 2, 3])


@dataclass
class Found:
    """A block of graphlets: type codes, the four roles as ranks, products of per-mille weights (-1: all 1)."""

    code: np.ndarray
    u: np.ndarray
    v: np.ndarray
    w: np.ndarray
    z: np.ndarray
    prod: np.ndarray


def bases(g: LocalGraph, types: Iterable[str] = TYPES, part: tuple[int, int] = (0, 1)) -> Iterator[tuple[np.ndarray, ...]]:
    """(kind, u, v, w, product) of all triangles and open wedges that the types need; u is the least end or centre.

    `part` = (i, n) takes the share i of n of the base edges, for tasks that are split.
    """
    types = set(types)
    u = np.repeat(np.arange(len(g.ids)), np.diff(g.start))
    v, weight = g.nbr, g.weight
    up = u < v
    if part[1] > 1:
        up &= (u * 31 + v) % part[1] == part[0]
    u, v, weight = u[up], v[up], weight[up]
    wedges = types & {"path", "star", "square"}
    for s in slices(g.degree(u) + g.degree(v)):
        eu, ev, ew = u[s], v[s], weight[s]
        at, w, tags, prod = tagged(g, [(eu, 1), (ev, 2)])
        bu, bv = eu[at], ev[at]
        keep = (w != bu) & (w != bv) & (w > bu)
        kind = tags
        ok = np.zeros(len(keep), bool)
        if types & {"k4", "diamond", "tailed"}:
            ok |= (kind == TRIANGLE) & (w > bv)
        if wedges:
            ok |= (kind == CENTER) & (w > bv)
        if wedges & {"path", "star"}:
            ok |= kind == END
        keep &= ok
        weight_of = prod * ew[at] if g.weighted else prod
        yield kind[keep], bu[keep], bv[keep], w[keep], weight_of[keep]


def explore(g: LocalGraph, kind: np.ndarray, u: np.ndarray, v: np.ndarray, w: np.ndarray, base_prod: np.ndarray, types: set[str]) -> Iterator[Found]:
    """The fourth vertex of every base, by its combined adjacency (4: u, 2: v, 1: w)."""
    for s in slices(g.degree(u) + g.degree(v) + g.degree(w)):
        k, bu, bv, bw = kind[s], u[s], v[s], w[s]
        at, z, tags, prod = tagged(g, [(bu, 4), (bv, 2), (bw, 1)])
        k, bu, bv, bw, bp = k[at], bu[at], bv[at], bw[at], base_prod[s][at]
        inside = (z != bu) & (z != bv) & (z != bw)
        code = np.full(len(z), -1)
        ones = ONES[tags]
        tri, mid, end = k == TRIANGLE, k == CENTER, k == END
        code[tri & (ones == 3) & (z > bw)] = CODE["k4"]
        lacking = np.where(tags == 3, bu, np.where(tags == 5, bv, bw))
        code[tri & (ones == 2) & (z > lacking)] = CODE["diamond"]
        code[tri & (ones == 1)] = CODE["tailed"]
        code[mid & (tags == 3) & (z > bu)] = CODE["square"]
        code[mid & (tags == 4) & (z > bw)] = CODE["star"]
        code[mid & ((tags == 2) | (tags == 1)) & (z > bu)] = CODE["path"]
        code[end & (tags == 2) & (z > bw)] = CODE["star"]
        code[end & (tags == 1) & (z > bu)] = CODE["path"]
        wanted = np.array([t in types for t in TYPES] + [False])
        keep = inside & wanted[code]
        p = prod[keep] * bp[keep] if g.weighted else prod[keep]
        yield Found(code[keep], bu[keep], bv[keep], bw[keep], z[keep], p)


def allowed_table(tuples: np.ndarray, colors: list[int]) -> np.ndarray:
    """Boolean over local colour numbers of the roles: whether the tuple belongs to the task."""
    local = {c: i for i, c in enumerate(colors)}
    table = np.zeros((len(colors),) * tuples.shape[1], bool)
    table[tuple(np.vectorize(local.get)(tuples).T)] = True
    return table


def quads(g: LocalGraph, types: Iterable[str] = TYPES, tuples: np.ndarray | None = None, part: tuple[int, int] = (0, 1), cut: int | None = None) -> Iterator[Found]:
    """All graphlets of the types, each once; with tuples, those whose roles have such colours.

    `cut`: a threshold on the product in per mille; bases whose product is below it are dropped as well.
    """
    types = set(types)
    local = None
    if tuples is not None:
        colors = sorted({int(c) for c in tuples.ravel()})
        table = allowed_table(tuples, colors)
        local = np.full(int(g.colors.max()) + 2 if len(g.colors) else 1, -1)
        for i, c in enumerate(colors):
            if c < len(local):
                local[c] = i
        local = local[g.colors]
        extends = table.any(-1)
    for kind, u, v, w, prod in bases(g, types, part):
        if local is not None:
            keep = extends[local[u], local[v], local[w]]
            kind, u, v, w, prod = kind[keep], u[keep], v[keep], w[keep], prod[keep]
        if cut is not None:
            edges = np.where(kind == TRIANGLE, 3, 2)
            keep = (prod > 0) & (prod >= cut * 1000 ** (edges - 1))
            kind, u, v, w, prod = kind[keep], u[keep], v[keep], w[keep], prod[keep]
        g.counters["base_visits"] += len(u) if local is None else int(table[local[u], local[v], local[w]].sum())
        for f in explore(g, kind, u, v, w, prod, types):
            if local is not None:
                keep = table[local[f.u], local[f.v], local[f.w], local[f.z]]
                f = Found(*(x[keep] for x in (f.code, f.u, f.v, f.w, f.z, f.prod)))
            if cut is not None:
                need = np.array([cut * 1000 ** (N_EDGES[t] - 1) for t in TYPES], np.int64)
                keep = (f.prod > 0) & (f.prod >= need[f.code])
                f = Found(*(x[keep] for x in (f.code, f.u, f.v, f.w, f.z, f.prod)))
            g.counters["emitted"] += len(f.code)
            yield f


def cliques(g: LocalGraph, k: int, tuples: np.ndarray | None = None, part: tuple[int, int] = (0, 1)) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """k-cliques (columns of ranks, ascending) of arcs that go up in the order, and products of weights."""
    n = len(g.ids)
    u = np.repeat(np.arange(n), np.diff(g.start))
    keys = u * n + g.nbr
    local = table = None
    if tuples is not None:
        colors = sorted({int(c) for c in tuples.ravel()})
        table = allowed_table(tuples, colors)
        local = np.full(int(g.colors.max()) + 2 if len(g.colors) else 1, -1)
        for i, c in enumerate(colors):
            if c < len(local):
                local[c] = i
        local = local[g.colors]

    def ok(rows: np.ndarray) -> np.ndarray:
        return (table.any(tuple(range(rows.shape[0], k))) if rows.shape[0] < k else table)[tuple(local[r] for r in rows)]

    def grow(rows: np.ndarray, prod: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        if local is not None:
            keep = ok(rows)
            rows, prod = rows[:, keep], prod[keep]
        if rows.shape[0] == k:
            g.counters["emitted"] += rows.shape[1]
            yield rows, prod
            return
        for s in slices(g.degree(rows[-1])):
            part_rows = rows[:, s]
            owner, z, w = g.lists(part_rows[-1])
            g.counters["candidates"] += len(z)
            p = prod[s][owner] * w
            good = np.ones(len(z), bool)
            for r in part_rows[:-1]:
                key = r[owner] * n + z
                at = np.minimum(np.searchsorted(keys, key), max(len(keys) - 1, 0))
                hit = keys[at] == key
                good &= hit
                p = p * np.where(hit, g.weight[at], 1)
            yield from grow(np.vstack([part_rows[:, owner[good]], z[good]]), p[good])

    edge = np.arange(len(u))
    if part[1] > 1:
        edge = edge[(u * 31 + g.nbr)[edge] % part[1] == part[0]]
    for lo in range(0, len(edge), 200_000):
        e = edge[lo : lo + 200_000]
        yield from grow(np.vstack([u[e], g.nbr[e]]), g.weight[e])


def quads_local(src: np.ndarray, dst: np.ndarray, types: Iterable[str] = TYPES) -> tuple[LocalGraph, Iterator[Found]]:
    """The one-pass kernel on a whole graph in one process; edges are unordered pairs, once each."""
    a, b = np.concatenate([src, dst]), np.concatenate([dst, src])
    ids, deg = np.unique(a, return_counts=True)
    of = lambda x: deg[np.searchsorted(ids, x)]
    g = LocalGraph.build(a, b, of(a), of(b))
    return g, quads(g, types)
