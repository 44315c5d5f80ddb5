"""Tables, edge-list files and their writers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.operators.graph import normalize_edges
from quadlets.schemas import EDGES


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def edge_list(spark: SparkSession, path: str, kind: str = "text", comment: str = "#") -> DataFrame:
    """Reads edges from text (white space between ends), csv, tsv, json (src, dst), adjacency text or parquet."""
    if kind == "parquet":
        return normalize_edges(spark.read.parquet(path))
    if kind in ("csv", "tsv"):
        return normalize_edges(spark.read.schema(EDGES).option("sep", "," if kind == "csv" else "\t").option("comment", comment).csv(path))
    if kind == "json":
        return normalize_edges(spark.read.schema(EDGES).json(path))
    lines = spark.read.text(path).select(F.trim("value").alias("v")).where((F.col("v") != "") & ~F.col("v").startswith(comment))
    if kind == "adjacency":
        parts = lines.select(F.trim(F.split("v", ":")[0]).alias("src"), F.explode(F.split(F.split("v", ":")[1], ",")).alias("dst"))
        return normalize_edges(parts.select(F.expr("try_cast(src as bigint)").alias("src"), F.expr("try_cast(trim(dst) as bigint)").alias("dst")))
    if kind != "text":
        raise ValueError(f"unknown kind of edge list: {kind}")
    parts = lines.select(F.split("v", r"\s+").alias("p"))
    return normalize_edges(parts.select(F.expr("try_cast(p[0] as bigint)").alias("src"), F.expr("try_cast(p[1] as bigint)").alias("dst")))


def write_edges(edges: DataFrame, path: str, kind: str = "parquet") -> None:
    """Writes edges in one of edge_list's kinds."""
    if kind == "adjacency":
        rows = edges.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("n"))
        rows.select(F.concat(F.col("src").cast("string"), F.lit(": "), F.concat_ws(",", F.col("n").cast("array<string>")))).write.text(path)
    elif kind == "text":
        edges.select(F.concat_ws(" ", F.col("src").cast("string"), F.col("dst").cast("string"))).write.text(path)
    elif kind == "tsv":
        edges.write.option("sep", "\t").csv(path)
    else:
        getattr(edges.write, kind)(path)


def write_graphlets(graphlets: DataFrame, path: str) -> None:
    graphlets.write.partitionBy("gtype").parquet(path)
