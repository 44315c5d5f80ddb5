"""Counts of a graph of items that share keys from the keys alone: one class of twins after the other, no edge is written.

A task holds the key sets of all classes, packed, and takes its share of the classes. For each it lists the neighbours by
the keys they share and makes, over these neighbours alone, a bit row for each other class: the union of its keys' rows. The
rows' weighed bits are co-degrees; those of the neighbours above it in the order (degree, id) hold its triangles and
4-cliques. Memory is linear in the memberships and dense graphs cost a word for 64 pairs. Every pair, triangle and
4-clique of classes is met at its least class, and once.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from decimal import Decimal

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.sources.shared import written

#: Memberships that a task holds, and items whose triples a 64-bit integer counts; larger tables go by joins.
FITS, ITEMS = 6_000_000, 2_000_000
#: Rows of packed classes, words of a table of bit rows at most, and keys of a class that are joined one position at a time.
PARTS, WORDS, POSITIONS = 32, 1 << 20, 64
STATS = ("t2", "t3", "dag_max")
COUNTS = ("path2", "pairs2", "closed2", "k2", "apart", "tailed", "k3", "k4_")
PACKED = ("name", "w", "deg", "n", "ids", "keys")


@dataclass(frozen=True)
class Egos:
    """sizes: id (class), w, deg; packed: rows of many classes as `pack` makes them."""

    sizes: DataFrame
    packed: DataFrame


def spread(start: np.ndarray, n: np.ndarray) -> np.ndarray:
    """start, start + 1, ... of n numbers for each start."""
    stop = np.cumsum(n)
    return np.arange(stop[-1] if len(n) else 0) + np.repeat(start - stop + n, n)


def pack(found: DataFrame) -> DataFrame:
    """Classes (class, w, deg, ids ascending, ks) in a few rows of little-endian 64-bit numbers."""

    def rows(key: tuple, table: pa.Table) -> pa.Table:
        flat = {n: table.column(n).combine_chunks() for n in ("class", "w", "deg", "ids", "ks")}
        sizes = pc.list_value_length(flat["ks"]).to_numpy(zero_copy_only=False)
        out = [*(flat[n].to_numpy(zero_copy_only=False) for n in ("class", "w", "deg")), sizes, *(flat[n].flatten().to_numpy(zero_copy_only=False) for n in ("ids", "ks"))]
        return pa.table({n: pa.array([x.astype("<i8").tobytes()], pa.binary()) for n, x in zip(PACKED, out)})

    kinds = ", ".join(f"{n} binary" for n in PACKED)
    return written(found.groupBy(F.pmod(F.xxhash64("class"), F.lit(PARTS))).applyInArrow(rows, kinds), "packed")


def over_tasks(packed: DataFrame, work, kind: str) -> DataFrame:
    """What `work` makes of (all classes, task, tasks), for as many tasks as a few for each core."""
    spark = packed.sparkSession
    tasks = max(16, 4 * spark.sparkContext.defaultParallelism)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if len(b)]
        if got:
            table = pa.Table.from_batches(got)
            yield from work(Graph(*(np.concatenate([np.frombuffer(x.as_py(), "<i8") for x in table.column(n)]) for n in PACKED)), table.column("id")[0].as_py(), tasks)

    return spark.range(0, tasks, 1, tasks).crossJoin(F.broadcast(packed)).mapInArrow(run, kind)


class Graph:
    """All classes in the order (degree, id), their keys, and each key's classes."""

    def __init__(self, name: np.ndarray, w: np.ndarray, deg: np.ndarray, n: np.ndarray, ids: np.ndarray, keys: np.ndarray) -> None:
        order = np.lexsort((name, deg))
        self.ids = ids[spread((np.cumsum(w) - w)[order], w[order])]
        keys = np.unique(keys, return_inverse=True)[1][spread((np.cumsum(n) - n)[order], n[order])].astype(np.int32)
        self.name, self.w, self.deg, self.n, self.keys = name[order], w[order], deg[order], n[order], keys
        self.of, self.ids_of = (np.cumsum(x) - x for x in (self.n, self.w))
        self.size = np.bincount(keys)
        self.members = np.repeat(np.arange(len(name), dtype=np.int32), self.n)[np.argsort(keys, kind="stable")]
        self.members_of = np.cumsum(self.size) - self.size
        self.mark = np.zeros(len(name), bool)
        self.local = np.empty(len(self.size), np.int32)
        self.row, self.held = np.full(len(self.size), -1, np.int32), np.zeros(0, np.int32)
        self.single = bool((self.w == 1).all())

    def keys_of(self, classes: np.ndarray) -> np.ndarray:
        return self.keys[spread(self.of[classes], self.n[classes])]

    def having(self, keys: np.ndarray) -> np.ndarray:
        """Classes with one of the keys, ascending."""
        found = self.members[spread(self.members_of[keys], self.size[keys])]
        if 16 * len(found) < len(self.mark):
            return np.unique(found)
        self.mark[found] = True
        out = np.flatnonzero(self.mark)
        self.mark[out] = False
        return out

    def near(self, u: int) -> np.ndarray:
        """Neighbours, ascending."""
        found = self.having(self.keys[self.of[u] : self.of[u] + self.n[u]])
        return found[found != u]


class Local:
    """Bit rows over some classes, the columns. A graph serves the one made last."""

    def __init__(self, graph: Graph, columns: np.ndarray) -> None:
        self.graph, self.columns, self.words = graph, columns, -(-len(columns) // 64)
        keys, place = graph.keys_of(columns), np.repeat(np.arange(len(columns)), graph.n[columns])
        graph.local[keys] = np.arange(len(keys))
        self.keys = keys[graph.local[keys] == np.arange(len(keys))]
        graph.row[graph.held] = -1  # a key of no column has the last row, without bits
        graph.row[self.keys] = np.arange(len(self.keys))
        graph.held = self.keys
        table = np.zeros((len(self.keys) + 1) * self.words, np.uint64)
        np.bitwise_or.at(table, graph.row[keys] * np.int64(self.words) + (place >> 6), np.uint64(1) << (place & 63).astype(np.uint64))
        self.table = table.reshape(len(self.keys) + 1, self.words)
        w = graph.w[columns]
        self.even = int(w[0]) if len(w) and (w == w[0]).all() else 0
        self.planes = [] if self.even else [(p, self.mask(w >> p & 1)) for p in range(int(w.max()).bit_length() if len(w) else 0) if (w >> p & 1).any()]

    def mask(self, bits: np.ndarray) -> np.ndarray:
        out = np.zeros(64 * self.words, np.uint8)
        out[: len(bits)] = bits
        return np.packbits(out, bitorder="little").view("<u8")

    def rows(self, classes: np.ndarray) -> np.ndarray:
        """Which columns each class shares a key with, itself included."""
        n = self.graph.n[classes]
        order = np.argsort(-n, kind="stable")
        start, n = self.graph.of[classes][order], n[order]
        out = np.zeros((len(classes), self.words), np.uint64)
        for p in range(min(int(n[0]) if len(n) else 0, POSITIONS)):
            some = int(np.searchsorted(-n, -p))
            out[:some] |= self.table.take(self.graph.row[self.graph.keys[start[:some] + p]], 0)
        for i in range(int(np.searchsorted(-n, -POSITIONS))):
            rest = self.graph.row[self.graph.keys[start[i] + POSITIONS : start[i] + n[i]]]
            for lo, hi in chunks(len(rest), self.words):
                out[i] |= np.bitwise_or.reduce(self.table.take(rest[lo:hi], 0), axis=0)
        back = np.empty_like(order)
        back[order] = np.arange(len(order))
        return out.take(back, 0)

    def weighed(self, rows: np.ndarray) -> np.ndarray:
        """Summed sizes of the classes in each row."""

        def count(x: np.ndarray) -> np.ndarray:
            return np.bitwise_count(x).sum(1, dtype=np.int64)

        if self.even:
            return self.even * count(rows)
        return sum((count(rows & m) << p for p, m in self.planes), np.zeros(len(rows), np.int64))


def later(lo: int, hi: int, words: int) -> np.ndarray:
    """Bit rows lo to hi of all columns after the row's own."""
    at, word = np.arange(lo, hi)[:, None], np.arange(words)
    own = ~np.uint64(0) << (at & 63).astype(np.uint64) << np.uint64(1)
    return np.where(word > at >> 6, ~np.uint64(0), np.where(word == at >> 6, own, np.uint64(0)))


def chunks(n: int, words: int) -> Iterator[tuple[int, int]]:
    step = max(64, WORDS // max(words, 1))
    return ((lo, min(lo + step, n)) for lo in range(0, n, step))


def stats_of(g: Graph, u: int) -> dict[str, int]:
    """Triangles of u and two classes above it, edges' triangles with two ends in one class, and its neighbours above it."""
    near, wu = g.near(u), int(g.w[u])
    up = near[near > u]
    w = g.w[up]
    local, t3 = Local(g, up), 0
    for lo, hi in chunks(len(up), local.words):
        t3 += int((w[lo:hi] * local.weighed(local.rows(up[lo:hi]) & later(lo, hi, local.words))).sum())
    same = near[g.deg[near] == g.deg[u]]
    above = int(g.w[near[g.deg[near] > g.deg[u]]].sum()) + int((g.ids[spread(g.ids_of[same], g.w[same])] > g.name[u]).sum())
    return {"t2": int((w * (wu + w - 2)).sum()) * wu // 2 if not g.single else 0, "t3": wu * t3, "dag_max": wu - 1 + above}


def counts_of(g: Graph, u: int) -> dict[str, int]:
    """The sums over edges, pairs apart, triangles and 4-cliques of classes whose least is u; `tailed` is twice its sum."""
    near, wu, du = g.near(u), int(g.w[u]), int(g.deg[u])
    split = int(np.searchsorted(near, u))
    up = near[split:]
    local = Local(g, np.concatenate([up, near[:split]]))  # those above it have the first columns
    keys = local.keys
    if 4 * int(g.size[keys].sum()) < int(g.of[-1] + g.n[-1] - g.of[u]):
        two = g.having(keys)
        two = two[two > u]
    else:
        two = np.arange(u + 1, len(g.name))
    shared = np.concatenate([np.zeros(0, np.int64), *(local.weighed(local.rows(two[lo:hi])) for lo, hi in chunks(len(two), local.words))])
    at = np.searchsorted(two, up)
    w, d, s = g.w[up], g.deg[up], shared[at] - g.w[up]  # a neighbour is among its own keys' classes
    t = wu + w - 2 + s
    far = np.ones(len(two), bool)
    far[at] = False
    a = shared[far]
    out = {
        "path2": wu * int((w * (d - 1)).sum()) * (du - 1), "pairs2": wu * int((w * (t * (t - 1) // 2)).sum()), "closed2": wu * int((w * t).sum()), "k2": 0,
        "apart": wu * int((g.w[two[far]] * (a * (a - 1) // 2)).sum()), "tailed": wu * int((w * t * (du + d - 4)).sum()), "k3": 0, "k4_": 0,
    }
    if not g.single:
        out["k2"] = sum(wu * (wu - 1) * (wu - 2) // 6 * x + wu * (x * (x - 1) * (x - 2) // 6) + (wu * (wu - 1) // 2) * (x * (x - 1) // 2) for x in w.tolist())
    words = -(-len(up) // 64)
    rows = np.concatenate([np.zeros((0, words), np.uint64), *(local.rows(up[lo:hi])[:, :words] & later(lo, hi, words) & local.mask(np.arange(len(near)) < len(up))[:words] for lo, hi in chunks(len(up), local.words))])
    inner = Local.__new__(Local)
    inner.even, inner.planes = local.even, [(p, m[:words]) for p, m in local.planes]
    for lo, hi in chunks(len(up), 64 * words):
        i, j = np.nonzero(np.unpackbits(rows[lo:hi].view(np.uint8), axis=1, bitorder="little"))
        i += lo
        if not g.single:
            out["k3"] += wu * int((w[i] * w[j] * (wu + w[i] + w[j] - 3)).sum()) // 2
        for x, y in chunks(len(i), words):
            out["k4_"] += wu * int((w[i[x:y]] * w[j[x:y]] * inner.weighed(rows.take(i[x:y], 0) & rows.take(j[x:y], 0))).sum())
    return out


def summed(egos: Egos, names: tuple[str, ...], each) -> DataFrame:
    """One row: the sums of what `each` makes of every class, the largest for dag_max, null without classes."""

    def work(g: Graph, task: int, tasks: int) -> Iterator[pa.RecordBatch]:
        total = None
        for u in range(task, len(g.name), tasks):
            got = each(g, u)
            total = {n: got[n] if total is None else max(total[n], got[n]) if n == "dag_max" else total[n] + got[n] for n in names}
        if total:
            yield pa.record_batch({n: pa.array([Decimal(total[n])], pa.decimal128(38, 0)) for n in names})

    parts = over_tasks(egos.packed, work, ", ".join(f"{n} decimal(38, 0)" for n in names))
    return parts.agg(*((F.max if n == "dag_max" else F.sum)(n).cast("decimal(38, 0)").alias(n) for n in names))


def egos(sets: DataFrame) -> Egos:
    """sets: i, ks (the keys of an item that other items have as well, ascending)."""
    found = written(sets.groupBy("ks").agg(F.array_sort(F.collect_list("i")).alias("ids")).select(F.col("ids")[0].alias("class"), F.size("ids").cast("long").alias("w"), "ids", "ks"), "twins")

    def near(g: Graph, task: int, tasks: int) -> Iterator[pa.RecordBatch]:
        mine = range(task, len(g.name), tasks)
        yield pa.record_batch({"id": pa.array(g.name[task::tasks]), "w": pa.array(g.w[task::tasks]), "deg": pa.array([int(g.w[u] - 1 + g.w[g.near(u)].sum()) for u in mine], pa.int64())})

    sizes = written(over_tasks(pack(found.withColumn("deg", F.lit(0).cast("long"))), near, "id long, w long, deg long"), "class-sizes")
    return Egos(sizes, pack(found.join(sizes.select(F.col("id").alias("class"), "deg"), "class")))
