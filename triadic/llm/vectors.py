"""What the vector operators share: rows of equal length, shards, query blocks and the merge of shard results."""

from __future__ import annotations

from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

HITS = "query_id long, vec_id long, score {}"


def clean(table: DataFrame) -> DataFrame:
    """vec_id, v (array of double): rows with an id and a vector of finite components; the others take no part."""
    v = F.col("embedding").cast("array<double>")
    t = table.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v"))
    bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return t.filter(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & ~bad)


def asked(rows: DataFrame, is_query: Column) -> DataFrame:
    """query_id, q: the queries. Of rows that share a vec_id the one with the least vector (component by component) asks."""
    return rows.filter(is_query).groupBy(F.col("vec_id").alias("query_id")).agg(F.min("v").alias("q"))


def matrix(column: pa.ChunkedArray, width: int | None = None) -> np.ndarray:
    """A list column as rows of doubles; shorter vectors are padded with zeros."""
    a = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if isinstance(a, pa.ChunkedArray):
        a = pa.concat_arrays(a.chunks)
    off = a.offsets.to_numpy()
    flat = a.values.to_numpy(zero_copy_only=False)
    size = np.diff(off)
    w = max(width or 0, int(size.max(initial=0)))
    if len(size) and (size == w).all():
        return flat[off[0] : off[-1]].reshape(len(size), w).astype(np.float64)
    out = np.zeros((len(size), w))
    row = np.repeat(np.arange(len(size)), size)
    out[row, np.arange(len(row)) - np.repeat(off[:-1] - off[0], size)] = flat[off[0] : off[-1]]
    return out


def same_width(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    w = max(a.shape[1], b.shape[1])
    return np.pad(a, ((0, 0), (0, w - a.shape[1]))), np.pad(b, ((0, 0), (0, w - b.shape[1])))


def sharded(rows: DataFrame, shard_rows: int | None, shard_bytes: int) -> tuple[DataFrame, int, int]:
    """(rows with their shard, the number of shards, the rows that a task holds at most). Unless ``shard_rows`` is given, shards
    grow with the square root of the rows until one holds ``shard_bytes``: queries meet every shard, so fewer shards mean fewer copies of them."""
    n, width = rows.agg(F.count(F.lit(1)), F.max(F.size("v"))).first()
    most = max(1024, shard_bytes // (8 * max(1, width or 1)))
    n_shards = max(1, -(-n // (shard_rows or min(most, max(8192, 32 * isqrt(n))))))
    return rows.withColumn("shard", F.pmod(F.xxhash64("vec_id", F.lit(41)), F.lit(n_shards)).cast("int")), n_shards, most


def to_all_shards(queries: DataFrame, n_shards: int, block_rows: int) -> tuple[DataFrame, int]:
    """queries(query_id, q) once for each shard, in blocks that a task can hold."""
    n_blocks = max(1, -(-queries.count() // block_rows))
    q = queries.withColumn("block", F.pmod(F.xxhash64("query_id", F.lit(43)), F.lit(n_blocks)).cast("int"))
    return q.withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(n_shards - 1)))), n_blocks


def merged(hits: DataFrame, k: int, *finer: Column) -> DataFrame:
    """The k best of each query over all shards; ties go by the finer order, if any, then to the smaller vec_id."""
    w = Window.partitionBy("query_id").orderBy(F.col("score").desc(), *finer, "vec_id")
    return hits.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k highest scores, ties to smaller ids."""
    if len(scores) > k:
        least = np.partition(scores, len(scores) - k)[len(scores) - k]
        near = np.flatnonzero(scores >= least)
    else:
        near = np.arange(len(scores))
    return near[np.lexsort((ids[near], -scores[near]))[:k]]
