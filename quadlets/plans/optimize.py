"""Choice of strategy, and an explanation of what a run will do."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadlets.operators import enumerate as en
from quadlets.operators import extras, relational
from quadlets.plans import catalogue, counts, measures
from quadlets.schemas import TYPES

#: Arcs that a task may hold, and colours beyond which reads outgrow the work saved.
TASK_BYTES = 1 << 30
MOST_COLORS = 40


@dataclass(frozen=True)
class Choice:
    strategy: str
    rho: int
    reason: str


def choose(edges: DataFrame, emit: str, types: Iterable[str] = TYPES, cores: int = 8, task_bytes: int = TASK_BYTES) -> Choice:
    """tasks while a task's arcs fit; counts alone by closed forms; else the relational twin, which spills."""
    types, m = set(types), edges.count()
    if emit == "counts" and types == set(TYPES):
        return Choice("closed_form", 0, "counts of all types need no enumeration")
    if types == {"k4"}:
        return Choice("cliques", catalogue.choose_rho(m, cores, task_bytes), "only 4-cliques: oriented arcs, no wedges")
    rho = catalogue.choose_rho(m, cores, task_bytes)
    if 12 * 2 * m / rho**2 * 40 > task_bytes:
        return Choice("relational", 0, f"a task of {MOST_COLORS} colours would still hold more than {task_bytes} bytes")
    return Choice("tasks", rho, "a task's arcs fit")


def enumerate_auto(edges: DataFrame, types: Iterable[str] = TYPES, emit: str = "counts", strategy: str = "auto", rho: int | None = None, coloring: str = "mod", cores: int = 8, max_degree: int | None = None, splits: int = 1) -> DataFrame:
    """counts or vertex sets by the chosen strategy. `max_degree` drops hubs first (off by default)."""
    types = tuple(types)
    if max_degree:
        edges, _ = extras.cap_degree(edges, max_degree)
    choice = choose(edges, emit, types, cores) if strategy == "auto" else Choice(strategy, rho or 4, "asked for")
    r = rho or choice.rho
    if choice.strategy == "closed_form":
        return counts.closed_form(edges).where(F.col("gtype").isin(*types))
    if choice.strategy == "relational":
        rows = relational.quads(edges, types).select("gtype", F.array_sort(F.array(*"uvwz")).alias("vs"))
        return extras.type_counts(rows) if emit == "counts" else rows
    if choice.strategy == "cliques":
        if emit == "counts":
            return en.cliques(edges, 4, r, "counts", coloring, splits).select(F.lit("k4").alias("gtype"), "n")
        return en.cliques(edges, 4, r, coloring=coloring, splits=splits).select(F.lit("k4").alias("gtype"), "vs")
    if choice.strategy != "tasks":
        raise ValueError(f"unknown strategy: {choice.strategy}")
    return en.graphlets(edges, r, types, "counts" if emit == "counts" else "vertices", coloring, splits=splits)


def explain(edges: DataFrame, rho: int, coloring: str = "mod") -> str:
    """The engine's own line: tasks, predicted reads, base visits; Spark's plan comes from DataFrame.explain."""
    s = measures.graph_stats(edges).first()
    split = measures.color_split(edges, rho, coloring).first()
    reads = catalogue.reads(rho, s.m, split.m_neq)
    return f"color-tuple plan: rho={rho} tasks={catalogue.n_tasks(rho)} edges={s.m} reads={reads} base_visits={rho * (s.wedges_open + s.triangles)} d_max={s.d_max}"
