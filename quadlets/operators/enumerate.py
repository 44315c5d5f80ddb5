"""Distributed enumeration: replicate coloured arcs to tasks, run a kernel in each, finish."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.operators import graph, kernels
from quadlets.plans import catalogue
from quadlets.schemas import COUNTS, GRAPHLETS, TYPES

NAMES = np.array(TYPES, object)


def tagged_arcs(edges: DataFrame, rho: int, coloring: str = "mod", order: str = "degree", directed: bool = False) -> DataFrame:
    """a, b, da, db, ca, cb (and w where edges have pk): coloured arcs, both ways unless `directed`."""
    ordered = graph.orient(graph.with_order(edges, order))
    arcs = ordered if directed else graph.symmetrize(ordered)
    weight = [F.when(F.col("weak"), 0).otherwise(F.col("pk")).cast("long").alias("w")] if "weak" in edges.columns else [F.col("pk").cast("long").alias("w")] if "pk" in edges.columns else []
    return graph.color(arcs, rho, coloring).select("a", "b", F.col("ka.deg").alias("da"), F.col("kb.deg").alias("db"), "ca", "cb", *weight)


def replicate(arcs: DataFrame, cat: DataFrame) -> DataFrame:
    """Each arc once for every task (and part) that reads its colour pair; the catalogue is bounded by rho and broadcast."""
    return arcs.join(F.broadcast(cat), ["ca", "cb"])


def read_task_files(spark: SparkSession, path: str, colors: Iterable[int], k: int = 4) -> DataFrame:
    """The arcs of one task from folders that graph.partition_arcs has written: only its colour pairs' folders are read."""
    colors = list(colors)
    mine = F.col("ca").isin(colors) & F.col("cb").isin(colors)
    return spark.read.parquet(path).where(mine if len(colors) < k else mine & (F.col("ca") != F.col("cb")))


def local_graph(table: pa.Table) -> kernels.LocalGraph:
    col = lambda c: table.column(c).to_numpy().astype(np.int64)
    return kernels.LocalGraph.build(*(col(c) for c in ("a", "b", "da", "db", "ca", "cb")), col("w") if "w" in table.column_names else None)


def task_of(table: pa.Table) -> tuple[int, ...]:
    return catalogue.unpack_colors(table.column("task_id")[0].as_py())


def graphlets(edges: DataFrame, rho: int = 4, types: Iterable[str] = TYPES, emit: str = "rows", coloring: str = "mod", order: str = "degree", splits: int = 1, cut: int | None = None) -> DataFrame:
    """All induced connected four-vertex subgraphs of the types, each once.

    emit: rows (gtype, u, v, w, z in discovery roles), counts (gtype, n), vertices (gtype, vs sorted), weighted
    (gtype, n_edges, prod, n: counts by product of per-mille weights), or visits (kernel counters). `splits` deals each
    task's base edges to that many parts, against skew. `cut`: threshold in per mille on the weights' product.
    """
    types = tuple(types)
    if unknown := set(types) - set(TYPES):
        raise ValueError(f"unknown types: {sorted(unknown)}")
    cat = catalogue.catalogue(edges.sparkSession, rho, 4, splits)
    dealt = replicate(tagged_arcs(edges, rho, coloring, order), cat).groupBy("task_id", "part")

    def run(table: pa.Table) -> Iterator[kernels.Found | kernels.LocalGraph]:
        g = local_graph(table)
        colors = task_of(table)
        part = (table.column("part")[0].as_py(), table.column("parts")[0].as_py())
        for f in kernels.quads(g, types, catalogue.task_tuples(colors, rho), part, cut):
            yield g, f
        yield g, None

    def as_counts(key: tuple, table: pa.Table) -> pa.Table:
        n = np.zeros(len(TYPES), np.int64)
        for _, f in run(table):
            if f is not None:
                n += np.bincount(f.code, minlength=len(TYPES))
        return pa.table({"gtype": pa.array(TYPES), "n": pa.array(n)})

    def as_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g, f in run(pa.Table.from_batches(list(batches))):
            for lo in range(0, len(f.code) if f is not None else 0, 65536):
                s = slice(lo, lo + 65536)
                yield pa.record_batch({"gtype": pa.array(NAMES[f.code[s]], pa.string())} | {c: pa.array(g.ids[getattr(f, c)[s]]) for c in "uvwz"})

    def as_weighted(key: tuple, table: pa.Table) -> pa.Table:
        codes, prods = [], []
        for _, f in run(table):
            if f is not None and len(f.code):
                codes.append(f.code)
                prods.append(f.prod)
        if not codes:
            return pa.table({"gtype": pa.array([], pa.string()), "prod": pa.array([], pa.int64()), "n": pa.array([], pa.int64())})
        code, prod = np.concatenate(codes), np.concatenate(prods)
        order = np.lexsort((prod, code))
        code, prod = code[order], prod[order]
        first = np.flatnonzero(np.append(True, (code[1:] != code[:-1]) | (prod[1:] != prod[:-1])))
        return pa.table({"gtype": pa.array(NAMES[code[first]], pa.string()), "prod": pa.array(prod[first]), "n": pa.array(np.diff(np.append(first, len(code))))})

    def as_visits(key: tuple, table: pa.Table) -> pa.Table:
        g = None
        for g, _ in run(table):
            pass
        return pa.table({"task_id": pa.array([key[0].as_py()], pa.int64()), "arcs": pa.array([len(table)], pa.int64())} | {c: pa.array([g.counters[c]], pa.int64()) for c in ("base_visits", "candidates", "emitted")})

    if emit == "counts":
        kinds = edges.sparkSession.createDataFrame([(t,) for t in types], "gtype string")
        found = dealt.applyInArrow(as_counts, COUNTS).groupBy("gtype").agg(F.sum("n").alias("n"))
        return F.broadcast(kinds).join(found, "gtype", "left").select("gtype", F.coalesce("n", F.lit(0)).alias("n"))
    if emit == "weighted":
        return dealt.applyInArrow(as_weighted, "gtype string, prod long, n long").groupBy("gtype", "prod").agg(F.sum("n").alias("n"))
    if emit == "visits":
        return dealt.applyInArrow(as_visits, "task_id long, arcs long, base_visits long, candidates long, emitted long")
    rows = dealt.applyInArrow(as_rows, GRAPHLETS)
    if emit == "rows":
        return rows
    if emit == "vertices":
        return rows.select("gtype", F.array_sort(F.array(*"uvwz")).alias("vs"))
    raise ValueError(f"unknown emit mode: {emit}")


def cliques(edges: DataFrame, k: int = 4, rho: int = 4, emit: str = "rows", coloring: str = "mod", splits: int = 1) -> DataFrame:
    """k-cliques by the oriented kernel: vs (ascending ids), or the count."""
    cat = catalogue.catalogue(edges.sparkSession, rho, k, splits)
    dealt = replicate(tagged_arcs(edges, rho, coloring, directed=True), cat).groupBy("task_id", "part")

    def run(table: pa.Table) -> Iterator[np.ndarray]:
        g = local_graph(table)
        colors = task_of(table)
        part = (table.column("part")[0].as_py(), table.column("parts")[0].as_py())
        for rows, _ in kernels.cliques(g, k, catalogue.task_tuples(colors, rho, k), part):
            yield np.sort(g.ids[rows], 0)

    def as_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for r in run(pa.Table.from_batches(list(batches))):
            for lo in range(0, r.shape[1], 65536):
                block = r[:, lo : lo + 65536].T.copy()
                yield pa.record_batch({"vs": pa.ListArray.from_arrays(pa.array(np.arange(0, block.size + 1, k, dtype=np.int32)), pa.array(block.ravel()))})

    def as_count(key: tuple, table: pa.Table) -> pa.Table:
        return pa.table({"n": pa.array([sum(r.shape[1] for r in run(table))], pa.int64())})

    if emit == "counts":
        return dealt.applyInArrow(as_count, "n long").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    return dealt.applyInArrow(as_rows, "vs array<long>")


def triads(edges: DataFrame, rho: int = 3, coloring: str = "mod") -> DataFrame:
    """Three-node graphlets in one run: gtype (wedge, triangle) and the sorted vertices; k = 3 tasks."""
    cat = catalogue.catalogue(edges.sparkSession, rho, 3)
    dealt = replicate(tagged_arcs(edges, rho, coloring), cat).groupBy("task_id", "part")

    def as_rows(key: tuple, table: pa.Table) -> pa.Table:
        g = local_graph(table)
        tuples = catalogue.task_tuples(task_of(table), rho, 3)
        colors = sorted({int(c) for c in tuples.ravel()})
        ok = kernels.allowed_table(tuples, colors)
        local = np.array([colors.index(c) if c in colors else 0 for c in g.colors.tolist()], np.int64)
        kinds, parts = [], []
        for kind, u, v, w, _ in kernels.bases(g):
            keep = ok[local[u], local[v], local[w]]
            kinds.append(kind[keep])
            parts.append(np.sort(np.stack([g.ids[x[keep]] for x in (u, v, w)]), 0))
        kind = np.concatenate(kinds) if kinds else np.zeros(0, np.int64)
        r = np.concatenate(parts, 1) if parts else np.zeros((3, 0), np.int64)
        names = np.where(kind == kernels.TRIANGLE, "triangle", "wedge").astype(object)
        return pa.table({"gtype": pa.array(names, pa.string()), "a": pa.array(r[0]), "b": pa.array(r[1]), "c": pa.array(r[2])})

    return dealt.applyInArrow(as_rows, "gtype string, a long, b long, c long")


def with_ledger(edges: DataFrame, path: str, rho: int = 4, batch: int = 50, **options) -> DataFrame:
    """Counts of a run that can be resumed: tasks are done in batches, and each batch's task ids and counts are written.

    A restart reads the ledger and does only the tasks it lacks.
    """
    spark = edges.sparkSession
    every = [catalogue.pack_colors(c) for c in catalogue.task_colors(rho)]
    hadoop = spark._jvm.org.apache.hadoop.fs.Path(path)
    there = hadoop.getFileSystem(spark._jsc.hadoopConfiguration()).exists(hadoop)
    done = {r.task_id for r in spark.read.parquet(path).select("task_id").distinct().collect()} if there else set()
    cat = catalogue.catalogue(spark, rho)
    arcs = tagged_arcs(edges, rho, options.get("coloring", "mod"))
    todo = [t for t in every if t not in done]
    for lo in range(0, len(todo), batch):
        part = replicate(arcs, cat.where(F.col("task_id").isin(todo[lo : lo + batch]))).groupBy("task_id", "part")

        def counts(key: tuple, table: pa.Table) -> pa.Table:
            g, n = local_graph(table), np.zeros(len(TYPES), np.int64)
            for f in kernels.quads(g, TYPES, catalogue.task_tuples(task_of(table), rho)):
                n += np.bincount(f.code, minlength=len(TYPES))
            return pa.table({"task_id": pa.array([key[0].as_py()] * len(TYPES), pa.int64()), "gtype": pa.array(TYPES), "n": pa.array(n)})

        found = part.applyInArrow(counts, "task_id long, gtype string, n long")
        marks = spark.createDataFrame([(t, None, 0) for t in todo[lo : lo + batch]], "task_id long, gtype string, n long")
        found.unionByName(marks).write.mode("append").parquet(path)
    return spark.read.parquet(path).where("gtype is not null").groupBy("gtype").agg(F.sum("n").alias("n"))
