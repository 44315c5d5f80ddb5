"""Streams of events: window graphs, interval joins, deduplication, incremental counts."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from quadlets.operators.enumerate import graphlets
from quadlets.operators.graph import normalize_edges

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def events(spark: SparkSession, path: str, watermark: str = "30 minutes", files_per_trigger: int = 1) -> DataFrame:
    """Replays event files; rows later than the watermark are dropped by stateful operators."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path).withWatermark("ts", watermark)


def event_edges(stream: DataFrame, length: str = "10 minutes", slide: str | None = None, kind: str = "tumbling", event_type: str = "purchase") -> DataFrame:
    """start, src, dst of users in the same closed window: one stateful aggregation, then pairs within the row."""
    e = stream.where(F.col("event_type") == event_type)
    span = F.session_window("ts", length) if kind == "session" else F.window("ts", length, slide) if slide else F.window("ts", length)
    users = e.groupBy(span.alias("w")).agg(F.array_sort(F.collect_set("user_id")).alias("users"))
    pairs = users.select(F.col("w.start").alias("start"), F.posexplode("users").alias("i", "src"), "users")
    return pairs.select("start", "src", F.explode(F.slice("users", F.col("i") + 2, F.size("users"))).alias("dst"))


def interval_edges(left: DataFrame, right: DataFrame, seconds: int) -> DataFrame:
    """Pairs of users with events at most `seconds` apart: a stream-stream join bounded by both watermarks."""
    a = left.select(F.col("user_id").alias("src"), F.col("ts").alias("ta"))
    b = right.select(F.col("user_id").alias("dst"), F.col("ts").alias("tb"))
    return a.join(b, F.expr(f"tb >= ta and tb <= ta + interval {seconds} seconds and src != dst"))


def enrich(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Static attributes; Spark plans the static side anew for each batch."""
    return stream.join(static, key, "left")


def dedup_edges(edges: DataFrame, time: str = "start") -> DataFrame:
    return edges.dropDuplicatesWithinWatermark(["src", "dst"]) if time == "ts" else edges.dropDuplicates(["src", "dst", time])


def window_graphlets(edges: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str, rho: int = 3) -> None:
    """Counts of every closed window: window, gtype, n. A batch is redone under its own id, so the sink can overwrite."""

    def each(batch: DataFrame, batch_id: int) -> None:
        batch.persist()
        try:
            for row in batch.select("start").distinct().toLocalIterator():
                one = normalize_edges(batch.where(F.col("start") == row.start))
                sink(graphlets(one, rho, emit="counts", coloring="hash").withColumn("start", F.lit(row.start)), batch_id)
        finally:
            batch.unpersist()

    edges.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def type_of(adjacent: dict[int, set[int]], four: tuple[int, ...]) -> str | None:
    """Type of the induced subgraph on four vertices, None if not connected."""
    degree = [sum(1 for y in four if y in adjacent.get(x, ())) for x in four]
    m, top, low = sum(degree) // 2, max(degree), min(degree)
    if low == 0 or m < 3:
        return None
    return {(3, 3): "star", (3, 2): "path", (4, 3): "tailed", (4, 2): "square", (5, 3): "diamond", (6, 3): "k4"}[m, top]


def add_edge(adjacent: dict[int, set[int]], counts: dict[str, int], a: int, b: int) -> None:
    """Adds an edge and moves the types of the 4-sets that hold both ends and are connected with it."""
    if a == b or b in adjacent.get(a, ()):
        return
    na, nb = adjacent.setdefault(a, set()), adjacent.setdefault(b, set())
    near = (na | nb) - {a, b}
    pairs = {frozenset((x, y)) for x in near for y in (near | set().union(*(adjacent[n] for n in near)) if near else ()) if x != y and x not in (a, b) and y not in (a, b)}
    before = {p: type_of(adjacent, (a, b, *p)) for p in pairs}
    na.add(b)
    nb.add(a)
    for p, old in before.items():
        new = type_of(adjacent, (a, b, *p))
        if old != new:
            if old:
                counts[old] -= 1
            if new:
                counts[new] = counts.get(new, 0) + 1


def incremental_counts(edges: DataFrame, key: str = "start") -> DataFrame:
    """key, gtype, n after each batch (update mode): the window's adjacency is state, each new edge re-types 4-sets."""
    out = T.StructType([edges.schema[key], T.StructField("gtype", T.StringType()), T.StructField("n", T.LongType())])
    state = T.StructType([T.StructField("edges", T.ArrayType(T.LongType())), T.StructField("names", T.ArrayType(T.StringType())), T.StructField("counts", T.ArrayType(T.LongType()))])

    def step(k: tuple, batches: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        flat, names, ns = held.get if held.exists else ([], [], [])
        adjacent: dict[int, set[int]] = {}
        for x, y in zip(flat[::2], flat[1::2]):
            adjacent.setdefault(x, set()).add(y)
            adjacent.setdefault(y, set()).add(x)
        counts, flat = dict(zip(names, ns)), list(flat)
        for pdf in batches:
            for x, y in zip(pdf["src"].tolist(), pdf["dst"].tolist()):
                if x != y and y not in adjacent.get(x, ()):
                    add_edge(adjacent, counts, x, y)
                    flat += [x, y]
        held.update((flat, list(counts), list(counts.values())))
        yield pd.DataFrame({key: [k[0]] * len(counts), "gtype": list(counts), "n": list(counts.values())})

    return edges.groupBy(key).applyInPandasWithState(step, out, state, "update", GroupStateTimeout.NoTimeout)


def replay(spark: SparkSession, frame: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there and returns the memory sink's table."""
    w = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    q = (w.option("checkpointLocation", checkpoint) if checkpoint else w).start()
    q.awaitTermination()
    return spark.table(name)
