"""Workload graphs over the given tables. One BIGINT column holds nodes of several kinds, told apart by their residue."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..operators.graph import Graph, encode_ids
from . import tables
from .tables import load


def _edge(a: Column, b: Column) -> Column:
    return F.struct(a.cast("long").alias("src"), b.cast("long").alias("dst"))


def kind(c: str, residue: int, of: int = 3) -> Column:
    return F.col(c).cast("long") * of + residue


def lines(spark: SparkSession, sf: str) -> DataFrame:
    """lineitem with its order's customer."""
    item = load(spark, sf, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey"])
    return item.join(load(spark, sf, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))


def trade(spark: SparkSession, sf: str) -> DataFrame:
    c, p, s = kind("o_custkey", 0), kind("l_partkey", 1), kind("l_suppkey", 2)
    return lines(spark, sf).select(F.inline(F.array(_edge(c, p), _edge(c, s), _edge(p, s))))


def copurchase(spark: SparkSession, sf: str) -> DataFrame:
    a = load(spark, sf, "lineitem", ["l_orderkey", "l_partkey"]).distinct()
    return a.select("l_orderkey", F.col("l_partkey").alias("src")).join(a.select("l_orderkey", F.col("l_partkey").alias("dst")), "l_orderkey").filter("src < dst").select("src", "dst")


def coship(spark: SparkSession, sf: str) -> DataFrame:
    a = load(spark, sf, "lineitem", ["l_orderkey", "l_suppkey"]).distinct()
    return a.select("l_orderkey", F.col("l_suppkey").alias("src")).join(a.select("l_orderkey", F.col("l_suppkey").alias("dst")), "l_orderkey").filter("src < dst").select("src", "dst")


def nationhub(spark: SparkSession, sf: str) -> DataFrame:
    c = load(spark, sf, "customer", ["c_custkey", "c_nationkey"]).select(kind("c_custkey", 0).alias("src"), kind("c_nationkey", 2).alias("dst"))
    s = load(spark, sf, "supplier", ["s_suppkey", "s_nationkey"]).select(kind("s_suppkey", 1).alias("src"), kind("s_nationkey", 2).alias("dst"))
    return c.unionByName(s).unionByName(lines(spark, sf).select(kind("o_custkey", 0).alias("src"), kind("l_suppkey", 1).alias("dst")))


def typed_events(spark: SparkSession, sf: str, events: DataFrame | None = None) -> DataFrame:
    """user_id, type (dense rank of the name), k, ts, event_id."""
    e = events if events is not None else load(spark, sf, "events", ["event_id", "user_id", "ts", "event_type", "props"])
    names = load(spark, sf, "events", ["event_type"]).distinct().select(F.col("event_type"), F.dense_rank().over(Window.orderBy("event_type")).alias("type"))
    return e.join(F.broadcast(names), "event_type").select("event_id", "user_id", "type", F.get_json_object("props", "$.k").cast("long").alias("k"), "ts")


def eventhub(spark: SparkSession, sf: str) -> DataFrame:
    u, t, k = kind("user_id", 0), kind("type", 1), kind("k", 2)
    return typed_events(spark, sf).select(F.inline(F.array(_edge(u, t), _edge(u, k), _edge(t, k))))


def partsupp(spark: SparkSession, sf: str) -> DataFrame:
    return load(spark, sf, "lineitem", ["l_partkey", "l_suppkey"]).select(kind("l_partkey", 0, 2).alias("src"), kind("l_suppkey", 1, 2).alias("dst"))


def chain(spark: SparkSession, sf: str) -> DataFrame:
    """Directed: each part to the next one of its order; the last has none (null)."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    item = load(spark, sf, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"])
    return item.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))


def pages(spark: SparkSession, sf: str) -> DataFrame:
    """page_id, host, href: one row for each link."""
    p = load(spark, sf, "pages", ["page_id", "url", "html"])
    return p.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))


def weblink(spark: SparkSession, sf: str) -> DataFrame:
    """String ids: host, page and href, each with its prefix."""
    h, p, r = F.concat(F.lit("h:"), "host"), F.concat(F.lit("p:"), F.col("page_id").cast("string")), F.concat(F.lit("r:"), "href")
    e = lambda a, b: F.struct(a.alias("src"), b.alias("dst"))
    return pages(spark, sf).select(F.inline(F.array(e(h, r), e(h, p), e(r, p))))


def vectors(spark: SparkSession, sf: str) -> DataFrame:
    """vec_id, e (array of double), n (its length)."""
    v = load(spark, sf, "embeddings", ["vec_id", "embedding"]).select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    return v.withColumn("n", F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, x: a + x * x)))


def similar_by_loop(spark: SparkSession, sf: str, least: float = 0.3, block: int = 1024) -> DataFrame:
    """Pairs of vectors with a cosine of 0.3 or more by a nested-loop join, as no key tells which could be near: the loop joins blocks of
    vectors, and a pair of blocks is one matrix product."""
    v = vectors(spark, sf).filter("n > 0")
    n = max(1, -(-v.count() // block))
    v = v.select(F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int").alias("own"), F.col("vec_id").alias("id"), F.transform("e", lambda x: x / F.col("n")).alias("unit"))
    b = spark.range(n).select(F.col("id").cast("int").alias("block"))
    pairs = b.join(b.select(F.col("block").alias("other")), F.col("block") <= F.col("other"))
    left = v.join(pairs, F.col("own") == F.col("block")).select("block", "other", "id", "unit").toDF("block", "other", "id", "unit")
    right = v.join(pairs, F.col("own") == F.col("other")).select("block", "other", "id", "unit").toDF("block", "other", "id", "unit")
    return _meet(left, right, least)


def similar(spark: SparkSession, sf: str, least: float = 0.3, block: int = 4096) -> DataFrame:
    """src, dst, cosine: the same pairs, exactly, block against block: vectors are dealt to blocks that a task holds, each block
    meets itself and every later one, and a pair of blocks is one matrix product. A block is sent once for each pair of
    blocks that it is in, so tasks and bytes go with the square of the number of blocks, not of rows."""
    v = vectors(spark, sf).filter("n > 0")
    n = max(1, -(-v.count() // block))
    v = v.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int"))
    left = v.select("block", F.explode(F.sequence("block", F.lit(n - 1))).alias("other"), F.col("vec_id").alias("id"), F.transform("e", lambda x: x / F.col("n")).alias("unit"))
    right = v.select(F.explode(F.sequence(F.lit(0), "block")).alias("block"), F.col("block").alias("other"), F.col("vec_id").alias("id"), F.transform("e", lambda x: x / F.col("n")).alias("unit"))
    return _meet(left, right, least)


def _meet(left: DataFrame, right: DataFrame, least: float) -> DataFrame:
    """block, other, id, unit on both sides: the pairs that are near enough of each pair of blocks."""
    schema = pa.schema([("src", pa.int64()), ("dst", pa.int64()), ("cosine", pa.float64())])

    def meet(a: pa.Table, b: pa.Table) -> pa.Table:
        out = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)]
        if a.num_rows and b.num_rows:
            (p, x), (q, y) = ((t.column("id").to_numpy(), pc.list_flatten(t.column("unit")).to_numpy().reshape(t.num_rows, -1)) for t in (a, b))
            own = a.column("block")[0] == b.column("other")[0]
            cosine = x @ y.T
            i, j = np.nonzero((np.round(cosine, 9) >= least) & ((p[:, None] < q[None, :]) if own else True))
            out = [np.minimum(p[i], q[j]), np.maximum(p[i], q[j]), np.round(cosine[i, j], 6)]
        return pa.Table.from_arrays([pa.array(c) for c in out], schema=schema)

    keys = ["block", "other"]
    return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(meet, "src long, dst long, cosine double")


def coded_weblink(spark: SparkSession, sf: str) -> DataFrame:
    return encode_ids(weblink(spark, sf))[0]


def lollipop(spark: SparkSession, sf: str) -> DataFrame:
    """A clique of 32 nodes with a path: the bound's tight example (the same at every scale)."""
    return tables.lollipop(spark, 32).toDF("src", "dst")


def hubs(spark: SparkSession, sf: str) -> DataFrame:
    """Hubs whose degree grows with the graph, as in follower graphs (the same at every scale)."""
    return tables.hubs(spark).toDF("src", "dst")


RAW = {"trade": trade, "copurchase": copurchase, "nationhub": nationhub, "eventhub": eventhub, "partsupp": partsupp, "coship": coship, "chain": chain, "weblink": coded_weblink, "similar": similar, "lollipop": lollipop, "hubs": hubs}


def graph(spark: SparkSession, sf: str, name: str) -> Graph:
    return Graph.of(RAW[name](spark, sf))
