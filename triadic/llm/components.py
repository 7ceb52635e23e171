"""Connected components by alternating stars, in DataFrame operations with staged rounds.

A round points every node's larger neighbours at the smallest node it knows, then does the same among the smaller ones;
rounds repeat until the edges no longer change (a logarithmic number in practice). The smallest node of a
neighbourhood comes from a pre-aggregated minimum joined back by merge (it grows with the edges, so it is never broadcast),
and adaptive execution may spread a hub's rows over tasks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .staging import staged


def _star(edges: DataFrame, larger: bool) -> DataFrame:
    """edges(u, v) with u > v. Large star: each node hangs its larger neighbours on its smallest neighbour or itself.
    Small star: each node hangs its smaller neighbours and itself on the smallest of them."""
    if larger:
        both = edges.select(F.explode(F.array(F.struct(F.col("u").alias("n"), F.col("v").alias("m")), F.struct(F.col("v").alias("n"), F.col("u").alias("m")))).alias("e")).select("e.n", "e.m")
        least = both.groupBy("n").agg(F.least(F.min("m"), F.first("n")).alias("low"))
        out = both.filter("m > n").join(least.hint("merge"), "n").select(F.col("m").alias("u"), F.col("low").alias("v"))
    else:
        least = edges.groupBy("u").agg(F.min("v").alias("low"))
        out = edges.join(least.hint("merge"), "u").select(F.explode(F.array("u", "v")).alias("u"), F.col("low").alias("v"))
    return out.filter("u > v").distinct()


def components(edges: DataFrame, a: str, b: str, most_rounds: int = 60) -> DataFrame:
    """node, component (its smallest node) for every node that has an edge to another."""
    now = staged(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).filter("u > v").distinct(), "edges")
    mark = lambda e: tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    seen = mark(now)
    for _ in range(most_rounds if seen[0] else 0):
        now = staged(_star(_star(now, True), False), "edges")
        new = mark(now)
        if new == seen:
            break
        seen = new
    else:
        if seen[0]:
            raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    roots = now.select(F.col("v").alias("node")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(roots.select("node", F.col("node").alias("component")))
