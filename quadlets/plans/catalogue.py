"""The colour-tuple plan: ordered colour tuples grouped into independent tasks, and what a task reads."""

from __future__ import annotations

from itertools import combinations, product
from math import comb

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def color_set(colors) -> tuple[int, ...]:
    return tuple(sorted(set(colors)))


def owner(colors: tuple[int, ...], rho: int) -> tuple[int, ...]:
    """The task of a colour set; a single colour goes to the pair with its successor."""
    if len(colors) == 1 and rho > 1:
        return color_set((colors[0], (colors[0] + 1) % rho))
    return colors


def tasks(rho: int, k: int = 4) -> list[tuple[tuple[int, ...], list[tuple[int, ...]]]]:
    """(colours, tuples) of each task, in order; every ordered colour tuple is in exactly one."""
    got: dict[tuple[int, ...], list] = {}
    for t in product(range(rho), repeat=k):
        got.setdefault(owner(color_set(t), rho), []).append(t)
    return sorted(got.items())


def task_colors(rho: int, k: int = 4) -> list[tuple[int, ...]]:
    """The tasks' colour sets without their tuples: small ones first."""
    if rho == 1:
        return [(0,)]
    return sorted(c for size in range(2, k + 1) for c in combinations(range(rho), size))


def task_tuples(colors: tuple[int, ...], rho: int, k: int = 4) -> np.ndarray:
    """The tuples of one task, made where they are needed."""
    whole = [t for t in product(colors, repeat=k) if color_set(t) == colors]
    single = [(c,) * k for c in colors if len(colors) == 2 and rho > 1 and owner((c,), rho) == colors]
    return np.array(whole + single, np.int64).reshape(-1, k)


def pack_colors(colors: tuple[int, ...]) -> int:
    """A task's id: its colours plus one, 12 bits each. So a row needs no list of colours beside the id."""
    return sum((c + 1) << (12 * i) for i, c in enumerate(colors))


def unpack_colors(task_id: int) -> tuple[int, ...]:
    return tuple(c - 1 for i in range(5) if (c := (task_id >> (12 * i)) & 0xFFF))


def n_tasks(rho: int, k: int = 4) -> int:
    return 1 if rho == 1 else sum(comb(rho, i) for i in range(2, k + 1))


def task_arcs(colors: tuple[int, ...], k: int = 4) -> list[tuple[int, int]]:
    """Arc sets a task reads: all ordered pairs, and equal colours only if it has fewer colours than roles."""
    return [(a, b) for a in colors for b in colors if a != b or len(colors) < k]


def catalogue(spark: SparkSession, rho: int, k: int = 4, splits: int = 1) -> DataFrame:
    """task_id, part, parts, ca, cb: a row per arc set of each task. Its size depends on rho alone.

    Above 40 colours the rows are made by executors from colour combinations, not by the driver.
    """
    if rho > 40:
        c = spark.range(rho).select(F.col("id").cast("int").alias("c"))
        base = c.select(F.array("c").alias("colors"))
        every = None
        for _ in range(2, k + 1):
            base = base.join(c, F.col("c") > F.element_at("colors", -1)).select(F.concat("colors", F.array("c")).alias("colors"))
            every = base if every is None else every.unionAll(base)
        every = every.withColumn("task_id", F.expr("aggregate(reverse(colors), 0L, (x, c) -> x * 4096 + c + 1)"))
    else:
        rows = [(pack_colors(c), list(c)) for c in task_colors(rho, k)]
        every = spark.createDataFrame(rows, "task_id long, colors array<int>")
    pairs = every.withColumn("ca", F.explode("colors")).withColumn("cb", F.explode("colors")).where((F.col("ca") != F.col("cb")) | (F.size("colors") < k))
    return pairs.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(splits - 1)))).withColumn("parts", F.lit(splits)).select("task_id", "part", "parts", "ca", "cb")


def tuples_df(spark: SparkSession, rho: int, k: int = 4) -> DataFrame:
    """All ordered tuples with their task's colours, made by joins of colour ranges."""
    df = spark.range(rho).select(F.col("id").cast("int").alias("c0"))
    for i in range(1, k):
        df = df.join(spark.range(rho).select(F.col("id").cast("int").alias(f"c{i}")), how="cross")
    cols = [f"c{i}" for i in range(k)]
    reduced = F.array_sort(F.array_distinct(F.array(*cols)))
    single = F.array_sort(F.array(F.col("c0"), F.pmod(F.col("c0") + 1, F.lit(rho)).cast("int")))
    return df.withColumn("colors", F.when((F.size(reduced) == 1) & F.lit(rho > 1), single).otherwise(reduced))


def tasks_df(spark: SparkSession, rho: int, k: int = 4) -> DataFrame:
    return tuples_df(spark, rho, k).groupBy("colors").agg(F.count("*").alias("n_tuples"))


def reads(rho: int, m: int, m_neq: int) -> int:
    """Undirected edges that all tasks read together."""
    return comb(rho, 2) * m - (rho - 2) * m_neq if rho > 1 else m


def expected_reads(rho: int, m: float) -> float:
    return m * (comb(rho, 2) - rho + 3 - 2 / rho)


def group_reads(rho: int, m: int, k: int = 4) -> int:
    return comb(rho - 1, k - 2) * m


def choose_rho(m: int, cores: int, task_bytes: int, bytes_per_arc: int = 40, per_core: int = 3, most: int = 40) -> int:
    """The fewest colours that give every core some tasks and let a task's arcs fit its memory."""
    for rho in range(2, most):
        if n_tasks(rho) >= per_core * cores and 12 * 2 * m / rho**2 * bytes_per_arc <= task_bytes:
            return rho
    return most


def rho_column(m: str, cores: str, task_bytes: int, bytes_per_arc: int = 40, per_core: int = 3, most: int = 40) -> Column:
    """choose_rho over columns of edge and core counts."""
    fits = (F.when((F.lit(n_tasks(rho)) >= per_core * F.col(cores)) & (24 * F.col(m) / rho**2 * bytes_per_arc <= task_bytes), rho) for rho in range(2, most))
    return F.coalesce(F.least(*fits), F.lit(most))
