"""What the methods are compared with: sampling, min-wise estimates, brute force, other orders, the optimiser's own plan."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import Graph, affine, arcs, rank_key
from .kernels import ranked_pivot
from .lists import count_by_lists
from .pivot import count_triangles


def coin(u: Column, v: Column, seed: int = 0) -> Column:
    """A repeatable number in [0, 1) for an edge."""
    return F.pmod(affine(u, seed) * 31 + affine(v, seed + 1), F.lit(1_000_003)) / F.lit(1_000_003.0)


def sampled(g: Graph, p: float, seed: int = 0) -> Graph:
    return Graph(g.edges.filter(coin(F.col("u"), F.col("v"), seed) < p))


def estimate_total_sampled(g: Graph, p: float, seed: int = 0, closure: str = "intersect") -> DataFrame:
    """p, sampled_triangles, estimate: exact on edges kept with probability p, divided by p cubed. A total only."""
    t = count_triangles(sampled(g, p, seed), closure)
    return t.select(F.lit(p).alias("p"), F.col("triangles").alias("sampled_triangles"), F.round(F.col("triangles") / F.lit(p) / F.lit(p) / F.lit(p), 3).alias("estimate"))


def estimate_bounded(g: Graph, kept: int, seed: int = 0) -> DataFrame:
    """kept, sampled_triangles, estimate: what one machine of bounded memory can say. The ``kept`` edges of least hash go to one task, which
    counts their triangles in arrays; the count is divided by the chance that three given edges are all kept. A total only."""
    rank = affine(F.col("u"), seed) * 31 + affine(F.col("v"), seed + 1)
    few = g.edges.orderBy(rank, "u", "v").limit(kept)

    def count(table: pa.Table) -> pa.Table:
        return pa.table({"t": pa.array([len(ranked_pivot(table.column("u").to_numpy(), table.column("v").to_numpy())[0])], pa.int64())})

    t = few.withColumn("one", F.lit(1)).groupBy("one").applyInArrow(count, "t long").agg(F.coalesce(F.sum("t"), F.lit(0)).alias("sampled_triangles"))
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    scale = F.lit(1.0)
    for i in range(3):
        scale = scale * (F.greatest(F.col("m") - i, F.lit(1)) / F.least(F.lit(max(1, kept - i)), F.greatest(F.col("m") - i, F.lit(1))))
    return t.crossJoin(m).select(F.lit(kept).cast("long").alias("kept"), "sampled_triangles", F.round(F.col("sampled_triangles") * scale, 2).alias("estimate"))  # one row each


def estimate_local_minhash(g: Graph, k: int = 16, seed: int = 0) -> DataFrame:
    """id, estimate: k min-hashes of each neighbourhood give the Jaccard similarity J of an edge's ends, hence
    J / (1 + J) * (du + dv) common neighbours; a node has half the sum over its edges."""
    sig = arcs(g.edges).groupBy("src").agg(F.count(F.lit(1)).alias("d"), F.array(*[F.min(affine(F.col("dst"), seed + 1 + i)) for i in range(k)]).alias("s"))
    e = g.edges.join(sig.select(F.col("src").alias("u"), F.col("d").alias("du"), F.col("s").alias("su")), "u")
    e = e.join(sig.select(F.col("src").alias("v"), F.col("d").alias("dv"), F.col("s").alias("sv")), "v")
    same = F.aggregate(F.zip_with("su", "sv", lambda a, b: (a == b).cast("int")), F.lit(0), lambda a, b: a + b)
    e = e.withColumn("common", same / (F.lit(k) + same) * (F.col("du") + F.col("dv")))
    return e.select(F.explode(F.array("u", "v")).alias("id"), "common").groupBy("id").agg(F.round(F.sum("common") / 2, 4).alias("estimate"))


def count_bruteforce(g: Graph) -> DataFrame:
    """u < v < w by ids, no ranking: the later neighbours of u and of v meet as lists."""
    return count_by_lists(g)


def count_id_order(g: Graph, order: str = "id") -> DataFrame:
    """The ranked method under another order: what the degree rule itself gains."""
    if order == "degree":
        return count_by_lists(g, ranked=g.ranked)
    # an order that follows from ids alone needs no degrees
    (a1, a2), (b1, b2) = (rank_key(order)(F.lit(None), F.col(c)) for c in ("u", "v"))
    first = (a1 < b1) | ((a1 == b1) & (a2 < b2))
    lo, hi = F.when(first, F.col("u")).otherwise(F.col("v")), F.when(first, F.col("v")).otherwise(F.col("u"))
    return count_by_lists(g, ranked=g.edges.select(lo.alias("lo"), hi.alias("hi")))


def count_sql_join(g: Graph) -> DataFrame:
    """A three-way self-join left to the optimiser."""
    spark = g.edges.sparkSession
    g.edges.createOrReplaceTempView("_edges_of_join")
    return spark.sql("SELECT count(*) AS triangles FROM _edges_of_join a, _edges_of_join b, _edges_of_join c WHERE a.u = b.u AND a.v = c.u AND b.v = c.v AND a.v < b.v")


def relative_error(estimate: DataFrame, exact: DataFrame, value: str = "estimate", truth: str = "triangles") -> DataFrame:
    """nodes, mean_error, p95_error, max_error of per-node estimates against exact counts; nodes missing on a side count as 0 there."""
    j = exact.select("id", F.col(truth).alias("t")).join(estimate.select("id", F.col(value).alias("e")), "id", "full_outer")
    err = F.abs(F.coalesce("e", F.lit(0)) - F.coalesce("t", F.lit(0))) / F.greatest(F.coalesce("t", F.lit(0)), F.lit(1))
    return j.select(err.alias("err")).agg(F.count(F.lit(1)).alias("nodes"), F.round(F.avg("err"), 4).alias("mean_error"), F.round(F.expr("percentile(err, 0.95)"), 4).alias("p95_error"), F.round(F.max("err"), 4).alias("max_error"))
