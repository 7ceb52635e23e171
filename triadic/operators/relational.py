"""Relational operators around the methods: predicates on graphs, cores, interval and as-of joins, neighbours by rank."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.staging import stage
from .graph import Graph, degrees, induced


def node_filter(g: Graph, nodes: DataFrame) -> Graph:
    return Graph(induced(g.edges, nodes))


def degree_filter(g: Graph, lo: int, hi: int | None = None) -> Graph:
    """Edges whose ends both have a degree in [lo, hi]."""
    keep = g.degrees.filter(F.col("degree") >= lo)
    return node_filter(g, keep if hi is None else keep.filter(F.col("degree") <= hi))


def drop_hubs(g: Graph, k: int) -> Graph:
    """Without the k nodes of highest degree (ties to smaller ids)."""
    top = g.degrees.orderBy(F.col("degree").desc(), "id").limit(k).select("id")
    return node_filter(g, g.degrees.join(F.broadcast(top), "id", "left_anti"))


def k_core(g: Graph, k: int, max_iter: int = 100) -> Graph:
    """The largest subgraph with all degrees k or more; a round per layer, staged, with one count to the driver. A long chain peels by
    a node a round: raise ``max_iter`` for those."""
    e = stage(g.edges)
    n = e.count()
    for _ in range(max_iter):
        kept = stage(induced(e, degrees(e).filter(F.col("degree") >= k).select("id")))
        m = kept.count()
        if m == n:
            return Graph(kept)
        e, n = kept, m
    raise RuntimeError(f"no {k}-core within {max_iter} rounds")


def ego(g: Graph, node: int) -> Graph:
    """The node, its neighbours and the edges among them."""
    near = g.arcs.filter(F.col("src") == node).select(F.col("dst").alias("id"))
    return node_filter(g, near.unionByName(g.edges.sparkSession.range(node, node + 1).select("id")))


def node_kind(id: Column, names: tuple[str, ...] = ("customer", "part", "supplier")) -> Column:
    return F.element_at(F.array(*[F.lit(n) for n in names]), (F.pmod(id, F.lit(len(names))) + 1).cast("int"))


def top_neighbours(g: Graph, k: int) -> DataFrame:
    """id, neighbour, place: each node's k neighbours of highest degree."""
    a = g.arcs.join(degrees(g.edges).select(F.col("id").alias("dst"), "degree"), "dst")
    w = Window.partitionBy("src").orderBy(F.col("degree").desc(), "dst")
    return a.withColumn("place", F.row_number().over(w)).filter(F.col("place") <= k).select(F.col("src").alias("id"), F.col("dst").alias("neighbour"), "place")


def interval_pairs(df: DataFrame, key: str, at: str, delta: int) -> DataFrame:
    """Pairs of rows within delta seconds of each other (first before second): an equi-join on time buckets, with each
    row sent to its own and the next bucket, and the exact distance as a residual."""
    b = F.floor(F.col(at) / delta).cast("long")
    x = df.select(F.col(key).alias("a"), F.col(at).alias("a_at"), F.explode(F.array(b, b + 1)).alias("bucket"))
    y = df.select(F.col(key).alias("b"), F.col(at).alias("b_at"), b.alias("bucket"))
    return x.join(y, "bucket").filter((F.col("b_at") - F.col("a_at")).between(0, delta) & ((F.col("a_at") < F.col("b_at")) | (F.col("a") < F.col("b")))).select("a", "b", "a_at", "b_at")


def asof_previous(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """left with the value of the latest right row of its key at its time or before: a union and one sorted window, no
    range join."""
    rows = left.select(*left.columns, F.lit(None).cast(dict(right.dtypes)[value]).alias("_v"), F.lit(1).alias("_left"))
    other = right.select(*[F.col(c) if c in (key, at) else F.lit(None).cast(t).alias(c) for c, t in left.dtypes], F.col(value).alias("_v"), F.lit(0).alias("_left"))
    w = Window.partitionBy(key).orderBy(at, "_left", "_v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.unionByName(other).withColumn("previous", F.last("_v", ignorenulls=True).over(w)).filter("_left = 1").drop("_v", "_left")


def diff_counts(a: DataFrame, b: DataFrame) -> DataFrame:
    """Nodes whose triangle counts differ between two methods: none, if both are right."""
    j = a.select("id", F.col("triangles").alias("a")).join(b.select("id", F.col("triangles").alias("b")), "id", "full_outer")
    return j.filter(~F.col("a").eqNullSafe(F.col("b")))
