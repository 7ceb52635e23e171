"""Clustering coefficients and what is read off them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import Graph, with_isolated
from .lists import counts_by_lists
from .parts import local_part_triples
from .pivot import local_full_pivot, local_triangles


def coefficient(t, d):
    """Edges among d neighbours over the possible ones; null for d < 2."""
    return F.try_divide((2 * t).cast("double"), F.nullif((d * (d - 1)), F.lit(0)).cast("double"))


def clustering(g: Graph, method: str = "intersect", undefined: str = "null", **options) -> DataFrame:
    """id, degree, triangles, cc of every node. method: 'intersect' (ranked pivot closed by intersection, the fastest
    measured), 'lists' (in waves that bound the disk; runs at once and keeps its counts), 'ranked' (closed by joining wedge rows), 'full' (or 'definition'), 'part', or 'auto',
    which asks the planner (``task_memory`` and ``bytes_per_edge`` are its options).
    undefined: what a node of degree below 2 gets: 'null', 'zero' or 'drop'."""
    if method == "auto":
        from ..plans.planner import plan_triangles

        plan = plan_triangles(g, **options)
        method, options = plan.method, {"rho": plan.rho, "kernel": "sql"} if plan.method == "part" else {}
    degree = g.degrees
    if method == "lists":
        degree, local = counts_by_lists(g, **options)
        if g.nodes is not None:
            degree = with_isolated(degree, g.nodes)
    elif method in ("full", "definition"):
        local = local_full_pivot(g, **options)
    elif method == "part":
        local = local_part_triples(g, **options)
    elif method in ("ranked", "intersect"):
        local = local_triangles(g, "hash" if method == "ranked" else "intersect", **options)
    else:
        raise ValueError("method must be auto, ranked, intersect, lists, full, definition or part")
    out = degree.join(local, "id", "left").select("id", "degree", F.coalesce("triangles", F.lit(0)).cast("long").alias("triangles"))
    out = out.withColumn("cc", coefficient(F.col("triangles"), F.col("degree")))
    if undefined == "zero":
        return out.withColumn("cc", F.coalesce("cc", F.lit(0.0)))
    if undefined == "drop":
        return out.filter("cc is not null")
    if undefined != "null":
        raise ValueError("undefined must be null, zero or drop")
    return out


def average_clustering(cl: DataFrame) -> DataFrame:
    return cl.agg(F.round(F.avg("cc"), 6).alias("average_cc"))


def transitivity(g: Graph) -> DataFrame:
    """Three times the triangles over the wedges."""
    t = local_triangles(g).agg(F.coalesce(F.sum("triangles"), F.lit(0)).alias("closed"))
    w = g.degrees.agg(F.sum(F.expr("degree * (degree - 1) div 2")).alias("wedges"))
    return t.crossJoin(w).select(F.round(F.try_divide(F.col("closed").cast("double"), F.col("wedges").cast("double")), 6).alias("transitivity"))  # one row each


def open_interval(cl: DataFrame) -> DataFrame:
    return cl.filter("cc > 0 and cc < 1")


def cc_histogram(cl: DataFrame, bins: int = 20, open_only: bool = True) -> DataFrame:
    """bin, nodes, share. The open interval leaves out coefficients of exactly 0 and 1."""
    from pyspark.sql.window import Window

    rows = open_interval(cl) if open_only else cl.filter("cc is not null")
    h = rows.select(F.least(F.floor(F.col("cc") * bins), F.lit(bins - 1)).cast("int").alias("bin")).groupBy("bin").agg(F.count(F.lit(1)).alias("nodes"))
    total = F.sum("nodes").over(Window.partitionBy(F.lit(0)))
    return h.select("bin", "nodes", F.round(F.col("nodes") / total, 6).alias("share"))


def brokers(cl: DataFrame, k: int, n: int = 20) -> DataFrame:
    """Nodes of degree k or more with the lowest coefficients: they mediate between others."""
    return cl.filter((F.col("degree") >= k) & F.col("cc").isNotNull()).orderBy("cc", F.col("degree").desc(), "id").limit(n)


def tight_nodes(cl: DataFrame, k: int, n: int = 20) -> DataFrame:
    return cl.filter((F.col("degree") >= k) & F.col("cc").isNotNull()).orderBy(F.col("cc").desc(), F.col("degree").desc(), "id").limit(n)
