"""Preparation that every method needs: simple graphs, degrees, and edges pointed by degree."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..schemas import EDGE_SET, require

MODULUS, FACTOR, OFFSET = 2147483647, 1103515245, 12345


def affine(x: Column, seed: int = 0) -> Column:
    """A universal hash of ids below 2**31 - 1 to that range, in arithmetic that every SQL engine repeats."""
    a = (FACTOR + 2 * seed * 40503) % MODULUS or 1
    b = (OFFSET + seed * 7919) % MODULUS
    return F.pmod(F.pmod(x, F.lit(MODULUS)) * F.lit(a) + F.lit(b), F.lit(MODULUS))


def valid_edges(raw: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    return raw.filter(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst)))


def symmetrise(raw: DataFrame) -> DataFrame:
    """Both directions of every edge, each once; one scan and one shuffle."""
    both = F.array(F.struct(F.col("src").alias("s"), F.col("dst").alias("d")), F.struct(F.col("dst").alias("s"), F.col("src").alias("d")))
    return valid_edges(raw).select(F.explode(both).alias("e")).select(F.col("e.s").alias("src"), F.col("e.d").alias("dst")).distinct()


def normalise(raw: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    """EdgeSet: no nulls, loops or parallel edges; u < v."""
    return valid_edges(raw, src, dst).select(F.least(src, dst).alias("u"), F.greatest(src, dst).alias("v")).distinct()


def arcs(edges: DataFrame) -> DataFrame:
    """Both directions of canonical edges, without a shuffle."""
    both = F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))
    return edges.select(F.inline(both))


def degrees(edges: DataFrame, nodes: DataFrame | None = None) -> DataFrame:
    """Degree of each node; with a node table, zeros for its isolated ones."""
    d = edges.select(F.explode(F.array("u", "v")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree"))
    return d if nodes is None else with_isolated(d, nodes)


def with_isolated(d: DataFrame, nodes: DataFrame) -> DataFrame:
    """The degrees of a node table's nodes, zero for those without edges."""
    return nodes.select("id").distinct().join(d, "id", "left").select("id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def rank_key(order: str) -> tuple:
    """How a node's place in the order follows from its degree and id."""
    keys = {"degree": lambda d, i: (d, i), "id": lambda d, i: (i, i), "hash": lambda d, i: (F.xxhash64(i), i)}
    if order not in keys:
        raise ValueError(f"order must be one of {sorted(keys)}")
    return keys[order]


def rank_edges(edges: DataFrame, of: DataFrame | None = None, order: str = "degree", strategy: str = "auto") -> DataFrame:
    """RankedEdges: each edge from its smaller to its larger node. strategy 'auto' leaves the joins to the size of the
    degrees, 'broadcast' and 'merge' force one; broadcasting is for degree tables of a checked size."""
    d = of if of is not None else degrees(edges)
    if strategy != "auto":
        d = d.hint(strategy)
    e = edges.join(d.select(F.col("id").alias("u"), F.col("degree").alias("du")), "u").join(d.select(F.col("id").alias("v"), F.col("degree").alias("dv")), "v")
    key = rank_key(order)
    (a1, a2), (b1, b2) = key(F.col("du"), F.col("u")), key(F.col("dv"), F.col("v"))
    first = (a1 < b1) | ((a1 == b1) & (a2 < b2))
    return e.select(
        F.when(first, F.col("u")).otherwise(F.col("v")).alias("lo"), F.when(first, F.col("v")).otherwise(F.col("u")).alias("hi"),
        F.when(first, F.col("du")).otherwise(F.col("dv")).alias("lo_deg"), F.when(first, F.col("dv")).otherwise(F.col("du")).alias("hi_deg"),
    )


def adjacency(ranked: DataFrame) -> DataFrame:
    """lo, lo_deg, out: the larger neighbours in rank order as structs (deg, id); at most sqrt(2m) of them."""
    return ranked.groupBy("lo").agg(F.first("lo_deg").alias("lo_deg"), F.array_sort(F.collect_list(F.struct(F.col("hi_deg").alias("deg"), F.col("hi").alias("id")))).alias("out"))


def induced(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    n = nodes.select("id").distinct()
    return edges.join(n.select(F.col("id").alias("u")), "u", "left_semi").join(n.select(F.col("id").alias("v")), "v", "left_semi").select("u", "v")


def encode_ids(raw: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(raw edges with BIGINT ids, dictionary id-name) for edges of any orderable type. Ids are places within a range
    partition after the partitions before it: a sort by ranges, no global window."""
    names = valid_edges(raw).select(F.explode(F.array("src", "dst")).alias("name")).distinct()
    part = names.repartitionByRange("name").sortWithinPartitions("name").withColumn("at", F.monotonically_increasing_id())
    part = part.withColumn("p", F.shiftright("at", 33)).withColumn("k", F.col("at").bitwiseAND(F.lit((1 << 33) - 1)))
    from pyspark.sql.window import Window

    base = part.groupBy("p").agg(F.count(F.lit(1)).alias("n")).select("p", F.coalesce(F.sum("n").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    words = part.join(base, "p").select((F.col("base") + F.col("k")).alias("id"), "name")
    coded = raw.join(words.select(F.col("id").alias("s"), F.col("name").alias("src")), "src").join(words.select(F.col("id").alias("d"), F.col("name").alias("dst")), "dst")
    return coded.select(F.col("s").alias("src"), F.col("d").alias("dst")), words


def decode_ids(df: DataFrame, words: DataFrame, column: str = "id", to: str = "name") -> DataFrame:
    """df with the names that a dictionary of encode_ids gives its ids."""
    return df.join(words.select(F.col("id").alias(column), F.col("name").alias(to)), column)


def profile(raw: DataFrame) -> DataFrame:
    """nodes, directed_edges, undirected_edges (both directions of each), one row."""
    good = valid_edges(raw)
    both = symmetrise(raw)
    a = good.distinct().agg(F.count(F.lit(1)).alias("directed_edges"))
    b = both.agg(F.countDistinct("src").alias("nodes"), F.count(F.lit(1)).alias("undirected_edges"))
    return b.crossJoin(a).select("nodes", "directed_edges", "undirected_edges")  # one row each


class Graph:
    """A simple graph: canonical edges, an optional node table, and what is derived from them on demand."""

    def __init__(self, edges: DataFrame, nodes: DataFrame | None = None):
        self.edges, self.nodes = require(edges, EDGE_SET).select("u", "v"), nodes

    @classmethod
    def of(cls, raw: DataFrame, src: str = "src", dst: str = "dst", nodes: DataFrame | None = None) -> Graph:
        return cls(normalise(raw, src, dst), nodes)

    @cached_property
    def degrees(self) -> DataFrame:
        return degrees(self.edges, self.nodes)

    @cached_property
    def ranked(self) -> DataFrame:
        return rank_edges(self.edges, degrees(self.edges))

    @property
    def arcs(self) -> DataFrame:
        return arcs(self.edges)

    def staged(self, path: str | None = None) -> Graph:
        """The same graph with its edges and ranked edges written once and read back: they are used several times."""
        from ..sources.staging import stage

        g = Graph(stage(self.edges, path and f"{path}/edges"), self.nodes)
        g.__dict__["ranked"] = stage(rank_edges(g.edges, degrees(g.edges)), path and f"{path}/ranked")
        return g
