"""Given tables, edge files in several forms, synthetic graphs, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.graph import Graph, affine, normalise


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "#") -> DataFrame:
    """src, dst of a text with one edge a line; lines that aren't two integers are dropped."""
    rows = spark.read.csv(path, sep=sep, comment=comment, schema="src bigint, dst bigint", mode="DROPMALFORMED", ignoreLeadingWhiteSpace=True, ignoreTrailingWhiteSpace=True)
    return rows.filter("src is not null and dst is not null")


def read_edges(spark: SparkSession, path: str, format: str, src: str = "src", dst: str = "dst", **options) -> DataFrame:
    """src, dst from parquet, orc, json or csv; text forms are read under an explicit schema."""
    reader = spark.read.format(format).options(**options)
    if format in ("json", "csv"):
        reader = reader.schema(f"{src} bigint, {dst} bigint")
    return reader.load(path).select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"))


def read_adjacency(spark: SparkSession, path: str) -> DataFrame:
    """src, dst of a text with a node and its neighbours a line, separated by white space."""
    parts = spark.read.text(path).select(F.split(F.trim("value"), r"\s+").alias("p")).filter(F.size("p") > 1)
    return parts.select(F.expr("try_cast(p[0] as bigint)").alias("src"), F.explode(F.slice("p", 2, F.size("p"))).alias("d")).select("src", F.expr("try_cast(d as bigint)").alias("dst")).filter("src is not null and dst is not null")


def from_query(spark: SparkSession, sql: str, src: str = "src", dst: str = "dst") -> Graph:
    return Graph(normalise(spark.sql(sql), src, dst))


def clique(spark: SparkSession, k: int) -> DataFrame:
    return spark.range(k).select(F.col("id").alias("u")).join(spark.range(k).select(F.col("id").alias("v")), F.col("u") < F.col("v"))


def star(spark: SparkSession, k: int) -> DataFrame:
    return spark.range(1, k + 1).select(F.lit(0).cast("long").alias("u"), F.col("id").alias("v"))


def path(spark: SparkSession, k: int, at: int = 0) -> DataFrame:
    return spark.range(at, at + k - 1).select(F.col("id").alias("u"), (F.col("id") + 1).alias("v"))


def bipartite(spark: SparkSession, a: int, b: int) -> DataFrame:
    return spark.range(a).select(F.col("id").alias("u"), F.explode(F.sequence(F.lit(a).cast("long"), F.lit(a + b - 1).cast("long"))).alias("v"))


def lollipop(spark: SparkSession, k: int) -> DataFrame:
    """A clique of k nodes with a path of k * k - k nodes at its last one."""
    return clique(spark, k).unionByName(path(spark, k * k - k + 1, k - 1))


def hubs(spark: SparkSession, n: int = 10_000, k: int = 8) -> DataFrame:
    """k hubs that each know half of n nodes, and a chance edge for each node: the degrees of a follower graph, whose wedges are nearly
    all at the hubs."""
    i = F.col("id")
    far = F.pmod(affine(i, 3), F.lit(n))
    to_hubs = F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda h: F.when(F.pmod(F.floor(affine(i * k + h) / 64), F.lit(2)) == 0, h + n))
    ends = F.filter(F.concat(F.array(far), to_hubs.cast("array<bigint>")), lambda x: x.isNotNull() & (x != i))
    return spark.range(n).select(i.alias("u"), F.explode(ends).alias("v"))


def random_graph(spark: SparkSession, n: int, p: float, seed: int = 0) -> DataFrame:
    coin = F.pmod(F.xxhash64("u", "v", F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    return spark.range(n).select(F.col("id").alias("u"), F.explode(F.sequence(F.col("id") + 1, F.lit(n).cast("long"))).alias("v")).filter(F.col("v") < n).filter(coin < p)


def write_graph(g: Graph, to: str, table: str | None = None, buckets: int = 8) -> None:
    """Edges, and ranked edges sorted within files by lo; with a table name also as a table bucketed by lo, which later
    joins on lo read without a shuffle."""
    g.edges.write.mode("overwrite").parquet(f"{to}/edges")
    g.ranked.sortWithinPartitions("lo").write.mode("overwrite").parquet(f"{to}/ranked")
    if table:
        g.ranked.write.mode("overwrite").bucketBy(buckets, "lo").sortBy("lo").saveAsTable(table)


def read_graph(spark: SparkSession, at: str) -> Graph:
    g = Graph(spark.read.schema("u bigint, v bigint").parquet(f"{at}/edges"))
    g.__dict__["ranked"] = spark.read.schema("lo bigint, hi bigint, lo_deg bigint, hi_deg bigint").parquet(f"{at}/ranked")
    return g


def write_clustering(df: DataFrame, to: str) -> None:
    df.write.mode("overwrite").parquet(to)


def write_edge_list(g: Graph, to: str, sep: str = "\t") -> None:
    g.edges.write.mode("overwrite").csv(to, sep=sep)


