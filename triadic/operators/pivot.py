"""Triangles by pivoting: the full method and the ranked one with its closures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .graph import Graph, adjacency, arcs

MAX_FULL_WEDGES = 200_000_000


def full_wedges(edges: DataFrame) -> DataFrame:
    """Every path of length two, once: pivot, a < b."""
    x = arcs(edges).select(F.col("src").alias("pivot"), F.col("dst").alias("a"))
    y = arcs(edges).select(F.col("src").alias("pivot"), F.col("dst").alias("b"))
    return x.join(y, "pivot").filter("a < b")


def _guard(g: Graph, max_wedges: int) -> None:
    from .measures import wedge_count

    n = wedge_count(g, "full").first()["wedges"]
    if n is not None and n > max_wedges:
        raise ValueError(f"the full method would build {n} wedges, more than {max_wedges}; use the ranked method")


def guarded_wedges(g: Graph, max_wedges: int | None = MAX_FULL_WEDGES) -> DataFrame:
    """All wedges, after a look at their number: a hub of degree d has d * (d - 1) / 2."""
    if max_wedges is not None:
        _guard(g, max_wedges)
    return full_wedges(g.edges)


def local_full_pivot(g: Graph, max_wedges: int | None = MAX_FULL_WEDGES) -> DataFrame:
    """id, triangles by the naive method: a pivot's closed wedges are its triangles. Guarded by the closed-form wedge count."""
    closed = guarded_wedges(g, max_wedges).join(g.edges.select(F.col("u").alias("a"), F.col("v").alias("b")), ["a", "b"], "left_semi")
    return closed.groupBy(F.col("pivot").alias("id")).agg(F.count(F.lit(1)).alias("triangles"))


def count_full_pivot(g: Graph, max_wedges: int | None = None) -> DataFrame:
    """Each triangle is closed at its three corners: the sum over pivots is three times the number. A pivot's neighbours are met
    as lists, so there is no limit; with ``max_wedges`` wedges are rows, up to so many."""
    if max_wedges is None:
        from .lists import count_by_lists

        return count_by_lists(g, both=True)
    t = local_full_pivot(g, max_wedges)
    return t.agg(F.expr("coalesce(sum(triangles), 0) div 3").alias("triangles"))


def wedges(ranked: DataFrame, shape: str = "join", strategy: str | None = None) -> DataFrame:
    """Wedges whose pivot is their smallest node, in rank order: pivot, a, b. shape 'array' unfolds each pivot's sorted neighbours (a row
    holds sqrt(2m) of them at most) and compares nothing; 'join' joins the edges with themselves."""
    if shape == "array":
        each = adjacency(ranked).select(F.col("lo").alias("pivot"), F.transform("out", lambda p: p["id"]).alias("out"))
        each = each.select("pivot", F.posexplode("out").alias("i", "a"), "out")
        return each.select("pivot", "a", F.explode(F.expr("slice(out, i + 2, size(out))")).alias("b"))
    x = ranked.select(F.col("lo").alias("pivot"), F.col("hi").alias("a"), F.col("hi_deg").alias("ad"))
    y = ranked.select(F.col("lo").alias("pivot"), F.col("hi").alias("b"), F.col("hi_deg").alias("bd"))
    if strategy:
        y = y.hint(strategy)
    before = (F.col("ad") < F.col("bd")) | ((F.col("ad") == F.col("bd")) & (F.col("a") < F.col("b")))
    return x.join(y, "pivot").filter(before).select("pivot", "a", "b")


def close(w: DataFrame, ranked: DataFrame, how: str = "join", salts: int = 8) -> DataFrame:
    """Triangles x, y, z in rank order: the wedges whose ends are an edge. A wedge (a, b) is in rank order already, so it
    meets the ranked edge a-b in that direction only.

    how: 'join' (equi-join), 'hash' (the same with the edges built as hash tables), 'cogroup' (wedges and edges under one
    key, kept where the key has an edge), 'salted' (hot keys dealt over ``salts`` tasks, edges copied to each)."""
    e = ranked.select(F.col("lo").alias("a"), F.col("hi").alias("b"))
    if how in ("join", "hash"):
        out = w.join(e.hint("shuffle_hash") if how == "hash" else e, ["a", "b"])
    elif how == "salted":
        out = w.withColumn("salt", F.pmod(F.xxhash64("pivot"), F.lit(salts)).cast("int"))
        out = out.join(e.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), ["a", "b", "salt"])
    elif how == "cogroup":
        both = w.select("a", "b", "pivot").unionByName(e.withColumn("pivot", F.lit(None).cast("long")))
        has = F.max(F.col("pivot").isNull()).over(Window.partitionBy("a", "b"))
        out = both.withColumn("has", has).filter("has and pivot is not null")
    else:
        raise ValueError("how must be join, hash, cogroup or salted")
    return out.select(F.col("pivot").alias("x"), F.col("a").alias("y"), F.col("b").alias("z"))


def triangles_intersect(ranked: DataFrame) -> DataFrame:
    """Triangles without wedge rows: each ranked edge (v, u) carries the part of v's array ranked above u, and meets u's array."""
    adj = adjacency(ranked)
    suffix = adj.select(F.col("lo").alias("x"), F.posexplode("out").alias("i", "p"), "out")
    suffix = suffix.select("x", F.col("p.id").alias("y"), F.expr("transform(slice(out, i + 2, size(out)), q -> q.id)").alias("rest")).filter(F.size("rest") > 0)
    other = adj.select(F.col("lo").alias("y"), F.transform("out", lambda q: q["id"]).alias("near"))
    return suffix.join(other, "y").select("x", "y", F.explode(F.array_intersect("rest", "near")).alias("z"))


def triangles(g: Graph, closure: str = "intersect") -> DataFrame:
    return triangles_intersect(g.ranked) if closure == "intersect" else close(wedges(g.ranked, "array"), g.ranked, closure)


def by_id(t: DataFrame) -> DataFrame:
    s = F.array_sort(F.array("x", "y", "z"))
    return t.select(s[0].alias("x"), s[1].alias("y"), s[2].alias("z"))


def count_triangles(g: Graph, closure: str = "intersect") -> DataFrame:
    return triangles(g, closure).agg(F.count(F.lit(1)).alias("triangles"))


def pivot_credits(g: Graph) -> DataFrame:
    """Triangles by their responsible (smallest) node."""
    return triangles(g).groupBy(F.col("x").alias("id")).agg(F.count(F.lit(1)).alias("credits"))


def local_triangles(g: Graph, closure: str = "intersect") -> DataFrame:
    """id, triangles for every node in one at least: all three corners are credited."""
    return triangles(g, closure).select(F.explode(F.array("x", "y", "z")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("triangles"))


def edge_support(g: Graph) -> DataFrame:
    """u, v, triangles for every edge in one at least."""
    pair = lambda p, q: F.struct(F.least(p, q).alias("u"), F.greatest(p, q).alias("v"))
    t = triangles(g).select(F.inline(F.array(pair("x", "y"), pair("x", "z"), pair("y", "z"))))
    return t.groupBy("u", "v").agg(F.count(F.lit(1)).alias("triangles"))


def closed_wedges(g: Graph) -> DataFrame:
    return wedges(g.ranked, "array").join(g.ranked.select(F.col("lo").alias("a"), F.col("hi").alias("b")), ["a", "b"], "left_semi")


def open_wedges(g: Graph, max_wedges: int | None = MAX_FULL_WEDGES) -> DataFrame:
    """All wedges whose ends aren't tied: pivot mediates between a < b. Guarded like the full method."""
    return guarded_wedges(g, max_wedges).join(g.edges.select(F.col("u").alias("a"), F.col("v").alias("b")), ["a", "b"], "left_anti")


def open_counts(g: Graph) -> DataFrame:
    """pivot, open: the number of a node's pairs of neighbours that aren't tied, where there are any: all its pairs but those of its triangles."""
    pairs = g.degrees.join(local_triangles(g), "id", "left").select(F.col("id").alias("pivot"), F.expr("degree * (degree - 1) div 2 - coalesce(triangles, 0)").alias("open"))
    return pairs.filter("open > 0")
