"""Connected components of an edge table, in rounds of joins; nothing is collected but a row count."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.llm.common import shared_folder

#: Nodes that a task contracts at a time.
FOREST = 500_000


def components(edges: DataFrame, most_rounds: int = 60, one_task: int = FOREST // 2) -> DataFrame:
    """edges(a, b) -> (node, component): the smallest node that can be reached, for every node of an edge.

    Large-star and small-star rounds: each node's larger neighbours are hung on its least neighbour, then its smaller
    ones, until nothing moves. Rounds are checkpointed to the shared folder, so lost executors cost no earlier round.
    Raises if nodes still move after `most_rounds`.
    Self-loops and repeated edges are fine; no edges give no rows. Up to `one_task` edges, whose number is checked, a
    single task joins them all and no round is needed; both ways give the same rows.
    """
    spark = edges.sparkSession
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(shared_folder(spark))

    def ordered(df: DataFrame) -> DataFrame:
        return df.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()

    def contracted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A task's own edges as stars around the least node of each of its components; memory: FOREST edges."""
        parent: dict[int, int] = {}

        def find(x: int) -> int:
            while parent[x] != x:
                parent[x] = x = parent[parent[x]]
            return x

        def root(x: int) -> int:
            parent.setdefault(x, x)
            return find(x)

        def stars() -> pa.RecordBatch:
            rows = [(x, r) for x in parent if (r := find(x)) != x]
            parent.clear()
            return pa.record_batch({"a": pa.array([r[0] for r in rows], pa.int64()), "b": pa.array([r[1] for r in rows], pa.int64())})

        for batch in batches:
            for x, y in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist()):
                p, q = root(x), root(y)
                if p != q:
                    parent[max(p, q)] = min(p, q)
            if len(parent) > FOREST:
                yield stars()
        yield stars()

    def labelled(stars: DataFrame) -> DataFrame:
        nodes = stars.groupBy("a").agg(F.min("b").alias("component")).withColumnRenamed("a", "node")
        return nodes.union(nodes.select(F.col("component").alias("node"), "component").distinct())

    if edges.count() <= one_task:
        return labelled(edges.where("a != b").coalesce(1).mapInArrow(contracted, "a long, b long"))
    now, before = ordered(ordered(edges).mapInArrow(contracted, "a long, b long")).checkpoint(), None
    for _ in range(most_rounds):
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"))
        # large star: every neighbour above a node goes to the node's least neighbour
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = ordered(large)
        # small star: every neighbour below a node, and the node, go to the least of them
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a").alias("a"), F.col("m").alias("b")))).alias("e")).select("e.*")
        now = ordered(small).checkpoint()
        state = now.agg(F.count("*").alias("n"), F.sum(F.hash("a", "b").cast("long")).alias("h")).first()
        if (state.n, state.h) == before:
            return labelled(now)
        before = (state.n, state.h)
    raise RuntimeError(f"components still move after {most_rounds} rounds")
