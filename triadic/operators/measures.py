"""Cost measures. The closed forms build no wedge: they are aggregations of degrees or part pairs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import Graph, affine, rank_edges
from .parts import expand, triples_of_pairs, with_parts
from .pivot import wedges
from .ranges import running_share

_PAIRS = "n * (n - 1) div 2"


def _sum(expr: str) -> Column:
    """Sums of hub pairs pass 64 bits at scale: added up as decimals, given back as integers where they fit."""
    return F.coalesce(F.sum(F.expr(expr).cast("decimal(38,0)")), F.lit(0)).cast("long")


def out_degrees(g: Graph, order: str = "degree") -> DataFrame:
    ranked = g.ranked if order == "degree" else rank_edges(g.edges, order=order)
    return ranked.groupBy(F.col("lo").alias("id")).agg(F.count(F.lit(1)).alias("n"))


def wedge_count(g: Graph, method: str, width: int = 10) -> DataFrame:
    """method, wedges, wedges_ordered (both directions), bytes. method: 'full', 'ranked', 'id' or 'hash' (other orders)."""
    d = g.degrees.select("id", F.col("degree").alias("n")) if method == "full" else out_degrees(g, "degree" if method == "ranked" else method)
    w = d.agg(_sum(_PAIRS).alias("wedges"))
    return w.select(F.lit(method).alias("method"), "wedges", (2 * F.col("wedges")).alias("wedges_ordered"), (F.lit(width) * F.col("wedges")).alias("bytes"))


def reduction_factor(g: Graph) -> DataFrame:
    f, r = wedge_count(g, "full").select(F.col("wedges").alias("full")), wedge_count(g, "ranked").select(F.col("wedges").alias("ranked"))
    return f.crossJoin(r).select("full", "ranked", F.round(F.try_divide(F.col("full").cast("double"), F.col("ranked").cast("double")), 4).alias("factor"))  # one row each


def max_pivot_load(g: Graph) -> DataFrame:
    """max_out, bound, ok: the largest first-round group against sqrt(2m)."""
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    out = out_degrees(g).agg(F.coalesce(F.max("n"), F.lit(0)).alias("max_out"))
    return out.crossJoin(m).select("max_out", F.floor(F.sqrt(2.0 * F.col("m"))).alias("bound"), (F.col("max_out") * F.col("max_out") <= 2 * F.col("m")).alias("ok"))  # one row each


def max_closure_load(g: Graph) -> DataFrame:
    """The hottest second-round key; this one builds the wedges."""
    return wedges(g.ranked).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("max_load"))


def work_ratio(g: Graph) -> DataFrame:
    """Ranked wedges over m ** 1.5: at most 1 / sqrt(2)."""
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    w = wedge_count(g, "ranked").select("wedges")
    return m.crossJoin(w).select("m", "wedges", F.round(F.col("wedges") / F.pow(F.col("m").cast("double"), 1.5), 6).alias("ratio"))  # one row each


def part_loads(g: Graph, rhos: tuple[int, ...], hash: str = "affine", seed: int = 0) -> DataFrame:
    """rho, triples, max_edges, mean_edges, total_edges, predicted: edges per triple, from counts of part pairs; edges
    aren't replicated. One pass over the edges counts the pairs for all rhos; a rho has rho squared pairs at most."""
    every = reduce(DataFrame.unionByName, [with_parts(g.edges, r, hash, seed).select(F.lit(r).alias("rho"), "pu", "pv") for r in rhos])
    p = every.groupBy("rho", F.least("pu", "pv").alias("i"), F.greatest("pu", "pv").alias("j")).agg(F.count(F.lit(1)).alias("n"))
    keys = reduce(DataFrame.unionByName, [triples_of_pairs(g.edges.sparkSession, r).filter("i <= j").select(F.lit(r).alias("rho"), "i", "j", F.explode("keys").alias("key")) for r in rhos])
    t = keys.join(F.broadcast(p), ["rho", "i", "j"], "left").groupBy("rho", "key").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    t = t.groupBy("rho").agg(F.count(F.lit(1)).alias("triples"), F.max("n").alias("max_edges"), F.sum("n").alias("total_edges"))
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    return t.crossJoin(m).select(  # m is one row
        "rho", "triples", "max_edges", F.round(F.col("total_edges") / F.col("triples"), 3).alias("mean_edges"), "total_edges", F.round(9.0 * F.col("m") / (F.col("rho") * F.col("rho")), 3).alias("predicted")
    )


def part_load(g: Graph, rho: int, hash: str = "affine", seed: int = 0) -> DataFrame:
    return part_loads(g, (rho,), hash, seed)


def tradeoff(g: Graph, rhos: tuple[int, ...], task_share: float) -> DataFrame:
    """rho, disk (shuffled edges over m), memory (the largest task's share of m), fits (whether that is within a task's share): what more
    parts cost and what they save."""
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    memory = F.col("max_edges") / F.col("m")
    return part_loads(g, rhos).crossJoin(m).select("rho", F.round(F.col("total_edges") / F.col("m"), 4).alias("disk"), F.round(memory, 4).alias("memory"), (memory <= task_share).alias("fits"))  # m is one row


def shuffled_edges(g: Graph, rho: int) -> DataFrame:
    """rho, rows, expected: the rows that the part method really shuffles, counted as they unfold, and what chance predicts for
    edges whose ends are dealt independently."""
    rows = expand(with_parts(g.edges, rho), rho, ()).agg(F.count(F.lit(1)).alias("rows"))
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    return rows.crossJoin(m).select(F.lit(rho).alias("rho"), "rows", F.floor(F.lit(3 * (rho - 1) * (rho - 2)) * F.col("m") / (2 * rho)).alias("expected"))  # one row each


def part_work(g: Graph, rho: int) -> DataFrame:
    """rho, work, ratio_m15: ranked wedges inside all triples (degrees in the whole graph order the nodes of a triple)."""
    e = expand(with_parts(g.ranked.select(F.col("lo").alias("u"), F.col("hi").alias("v")), rho), rho)
    w = e.groupBy("key", "u").agg(F.count(F.lit(1)).alias("n")).agg(_sum(_PAIRS).alias("work"))
    m = g.edges.agg(F.count(F.lit(1)).alias("m"))
    return w.crossJoin(m).select(F.lit(rho).alias("rho"), "work", F.round(F.col("work") / F.pow(F.col("m").cast("double"), 1.5), 6).alias("ratio_m15"))  # one row each


def load_by_bucket(g: Graph, method: str, buckets: int = 200) -> DataFrame:
    """bucket, work: wedges that pivots dealt to so many reducers by hash would build there."""
    d = g.degrees.select("id", F.col("degree").alias("n")) if method == "full" else out_degrees(g)
    return d.groupBy(F.pmod(affine(F.col("id")), F.lit(buckets)).cast("int").alias("bucket")).agg(_sum(_PAIRS).alias("work"))


def part_load_by_bucket(g: Graph, rho: int, buckets: int = 200) -> DataFrame:
    """bucket, work: edges that triples dealt to so many reducers would hold there."""
    e = expand(with_parts(g.edges, rho), rho)
    return e.groupBy(F.pmod(F.col("key"), F.lit(buckets)).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("work"))


def spread(loads: DataFrame) -> DataFrame:
    """max_over_mean, p50, p99 of loads(bucket, work)."""
    return loads.agg(F.round(F.max("work") / F.avg("work"), 4).alias("max_over_mean"), F.expr("percentile(work, 0.5)").alias("p50"), F.expr("percentile(work, 0.99)").alias("p99"))


def degree_skew(g: Graph, top: int = 10) -> DataFrame:
    """nodes, max_degree, max_share (of nodes), top_share: the wedges at the top nodes among all."""
    w = g.degrees.withColumn("w", F.expr("degree * (degree - 1) div 2"))
    best = w.orderBy(F.col("degree").desc(), "id").limit(top).agg(F.sum("w").alias("t"))
    total = w.agg(F.count(F.lit(1)).alias("nodes"), F.max("degree").alias("max_degree"), F.sum("w").alias("w"))
    return total.crossJoin(best).select("nodes", "max_degree", F.round(F.col("max_degree") / F.col("nodes"), 6).alias("max_share"), F.round(F.col("t") / F.col("w"), 6).alias("top_share"))  # one row each


def wedge_concentration(g: Graph) -> DataFrame:
    """place, id, share: the running share of wedges held by the nodes of highest degree."""
    t = running_share(g.degrees, [F.col("degree").desc(), F.col("id")], F.expr("degree * (degree - 1) div 2"))
    return t.select(F.col("place").cast("int").alias("place"), "id", F.round("share", 6).alias("share"))


def over(graphs: dict[str, Graph], measure) -> DataFrame:
    """The measure of each graph, with a workload column."""
    return reduce(DataFrame.unionByName, [measure(g).select(F.lit(w).alias("workload"), "*") for w, g in graphs.items()])
