"""SQL surface: table functions and views."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType

from quadlets.plans import catalogue
from quadlets.schemas import TYPES


@udtf(returnType="c0: int, c1: int, c2: int, c3: int, colors: array<int>")
class ColorTuples:
    """color_tuples(rho): every ordered colour 4-tuple with its task's colours."""

    def eval(self, rho: int) -> Iterator[tuple]:
        for colors, tuples in catalogue.tasks(rho):
            for t in tuples:
                yield (*t, list(colors))


@udtf(returnType="task_id: bigint, colors: array<int>, n_tuples: int")
class GraphletTasks:
    """graphlet_tasks(rho): the tasks of the color-tuple plan."""

    def eval(self, rho: int) -> Iterator[tuple]:
        for colors in catalogue.task_colors(rho):
            yield catalogue.pack_colors(colors), list(colors), len(catalogue.task_tuples(colors, rho))


@udtf(returnType="gtype: string, n: bigint")
class Quads:
    """quads(TABLE(arcs) PARTITION BY (task_id), rho): counts of each type in a task; arcs as operators.enumerate.replicate makes them."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.task = None
        self.rho = 0

    def eval(self, row, rho: int) -> Iterator[tuple]:
        self.rows.append((row["a"], row["b"], row["da"], row["db"], row["ca"], row["cb"]))
        self.task, self.rho = row["task_id"], rho
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        import numpy as np

        from quadlets.operators import kernels

        if self.rows:
            g = kernels.LocalGraph.build(*np.array(self.rows, np.int64).T)
            n = np.zeros(len(TYPES), np.int64)
            for f in kernels.quads(g, TYPES, catalogue.task_tuples(catalogue.unpack_colors(self.task), self.rho)):
                n += np.bincount(f.code, minlength=len(TYPES))
            yield from ((t, int(c)) for t, c in zip(TYPES, n) if c)


@pandas_udf(DoubleType())
def median_of(x: pd.Series) -> float:
    """Exact median of a group: for the six types' duplicate percentages."""
    return float(x.median())


def register(spark: SparkSession) -> None:
    spark.udtf.register("color_tuples", ColorTuples)
    spark.udtf.register("graphlet_tasks", GraphletTasks)
    spark.udtf.register("quads", Quads)
    spark.udf.register("median_of", median_of)


def as_views(spark: SparkSession, **frames) -> None:
    for name, df in frames.items():
        df.createOrReplaceTempView(name)


def median_duplicates(duplicates):
    return duplicates.agg(median_of(F.col("duplicate_pct")).alias("median_duplicate_pct"))
