"""Graphs made from the given tables: DataFrame recipes, each with (spark, sf_dir) -> edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.operators.extras import co_occurrence, extract_links, shared_lines
from quadlets.operators.graph import normalize_edges
from quadlets.sources.tables import table

#: Graphs with two kinds of vertices: ids are 2 * id and 2 * id + 1, so they are coloured by hash.
BIPARTITE = {"supp_part48", "cust_supp50", "cust_nation", "web_links"}


def co_supply(spark: SparkSession, sf_dir: str, least: float) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"]).where(F.col("l_quantity") >= least)
    return normalize_edges(co_occurrence(lines, "l_orderkey", "l_suppkey"))


def part_pairs(spark: SparkSession, sf_dir: str, least: float = 45) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_quantity"]).where(F.col("l_quantity") >= least)
    return normalize_edges(co_occurrence(lines, "l_orderkey", "l_partkey"))


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderpriority"]).where("o_orderpriority = '1-URGENT'")
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"]).where("l_quantity >= 47")
    customers, suppliers = table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    both = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey")).join(suppliers, F.col("l_suppkey") == F.col("s_suppkey"))
    return normalize_edges(both, "c_nationkey", "s_nationkey")


def bipartite(df: DataFrame, left: str, right: str) -> DataFrame:
    return normalize_edges(df.select((2 * F.col(left).cast("long")).alias("src"), (2 * F.col(right).cast("long") + 1).alias("dst")))


def supp_part(spark: SparkSession, sf_dir: str, least: float = 48) -> DataFrame:
    return bipartite(table(spark, sf_dir, "lineitem", ["l_suppkey", "l_partkey", "l_quantity"]).where(F.col("l_quantity") >= least), "l_suppkey", "l_partkey")


def cust_supp(spark: SparkSession, sf_dir: str, least: float = 50) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"]).where(F.col("l_quantity") >= least)
    orders = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    return bipartite(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "l_suppkey")


def cust_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bipartite(table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), "c_custkey", "c_nationkey")


def event_slots(spark: SparkSession, sf_dir: str, minutes: int = 10) -> DataFrame:
    """slot, user_id of purchases: users of a slot are adjacent in co_event."""
    events = table(spark, sf_dir, "events", ["ts", "user_id", "event_type"]).where("event_type = 'purchase'")
    slot = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / (minutes * 60_000_000))
    return events.select(slot.alias("slot"), "user_id")


def co_event(spark: SparkSession, sf_dir: str, minutes: int = 10) -> DataFrame:
    return normalize_edges(co_occurrence(event_slots(spark, sf_dir, minutes), "slot", "user_id"))


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return normalize_edges(shared_lines(table(spark, sf_dir, "documents", ["doc_id", "text"])))


def web_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and the paths they link to; a path's id is its rank among all paths (a dictionary of distinct strings)."""
    links = extract_links(table(spark, sf_dir, "pages", ["page_id", "html"]))
    return normalize_edges(links.select((2 * F.col("page_id")).alias("src"), (2 * F.xxhash64("path").bitwiseAND(F.lit((1 << 61) - 1)) + 1).alias("dst")))


RECIPES = {
    "co_supply48": lambda s, d: co_supply(s, d, 48), "co_supply45": lambda s, d: co_supply(s, d, 45), "part_pairs45": part_pairs,
    "nation_trade": nation_trade, "supp_part48": supp_part, "cust_supp50": cust_supp, "cust_nation": cust_nation,
    "co_event10": co_event, "doc_lines": doc_lines, "web_links": web_links,
}


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return RECIPES[name](spark, sf_dir)
