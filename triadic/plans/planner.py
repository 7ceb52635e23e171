"""Choosing a method and a number of parts from degree statistics and task memory, and looking at plans."""

from __future__ import annotations

import re
from dataclasses import dataclass
from math import ceil, isqrt, sqrt

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.graph import Graph
from ..operators.measures import wedge_count


PYTHON_WEIGHT = 4  # measured: seconds per byte of the part method's kernel over those of the joins


@dataclass(frozen=True)
class Plan:
    method: str
    rho: int
    edges: int
    full_wedges: int
    ranked_wedges: int
    part_edges: int


def choose_rho(m: int, bytes_per_edge: int, budget: int, slack: int = 2) -> int:
    """The least rho of 3 or more whose triples (9 m / rho ** 2 edges, with slack for hubs) fit the budget, at most sqrt(m)."""
    want = ceil(3 * sqrt(m * bytes_per_edge * slack / budget)) if m else 3
    return max(3, min(want, max(3, isqrt(m))))


def emitted(m: int, rho: int) -> int:
    """Edges that the part method shuffles, in expectation."""
    return m * 3 * (rho - 1) * (rho - 2) // (2 * rho)


def figures(g: Graph, task_memory: int = 1 << 30, bytes_per_edge: int = 64) -> DataFrame:
    """m, full_wedges, ranked_wedges, part_rho, part_edges, and what each method shuffles in bytes: one row, from three sums.

    Ranked pivot by joins ships its edges twice and each wedge as a row; by intersection the neighbour arrays, and 8 bytes a
    wedge. Parts ship part_edges rows, which PYTHON_WEIGHT scales for the kernel that reads them outside the JVM."""
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    t = m.crossJoin(wedge_count(g, "full").select(F.col("wedges").alias("full_wedges"))).crossJoin(wedge_count(g, "ranked").select(F.col("wedges").alias("ranked_wedges")))  # one row each
    rho = F.ceil(3 * F.sqrt(F.col("m") * F.lit(2.0 * bytes_per_edge / task_memory)))
    t = t.withColumn("part_rho", F.greatest(F.lit(3), F.least(rho, F.floor(F.sqrt(F.col("m").cast("double"))))).cast("int"))
    t = t.withColumn("part_edges", F.floor(1.5 * (F.col("part_rho") - 1) * (F.col("part_rho") - 2) / F.col("part_rho") * F.col("m")).cast("long"))
    t = t.withColumn("ranked_bytes", 24 * F.col("m") + 24 * F.col("ranked_wedges")).withColumn("intersect_bytes", 48 * F.col("m") + 8 * F.col("ranked_wedges"))
    return t.withColumn("part_bytes", 24 * PYTHON_WEIGHT * F.col("part_edges"))


def plan_table(g: Graph, task_memory: int = 1 << 30, bytes_per_edge: int = 64) -> DataFrame:
    """The planner's figures and its choice: the method that ships least."""
    best = F.when(F.col("ranked_bytes") <= F.least("intersect_bytes", "part_bytes"), "ranked").when(F.col("intersect_bytes") <= F.col("part_bytes"), "intersect").otherwise("part")
    return figures(g, task_memory, bytes_per_edge).withColumn("choice", best)


def plan_triangles(g: Graph, task_memory: int = 1 << 30, bytes_per_edge: int = 64, black_box: bool = False) -> Plan:
    """The row of ``plan_table``; with a kernel of the caller's own (black_box) always parts."""
    r = plan_table(g, task_memory, bytes_per_edge).first()
    return Plan("part" if black_box else r.choice, r.part_rho, r.m, r.full_wedges, r.ranked_wedges, r.part_edges)


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_exchanges(df: DataFrame) -> int:
    """Shuffles in the plan: the rounds of the method."""
    return len(re.findall(r"Exchange (?:hash|range|Single|Round)", plan_text(df)))
