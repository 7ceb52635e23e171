"""Neighbour lists that meet in arrays: no wedge is a row. Of the two ends of an edge, the one with the shorter list sends it to the other,
so what is sent is the sum of the lesser lengths, O(m ** 1.5) under any order. It is sent in waves, each of which leaves only
its counts: a wave sends about twice as much as the edges themselves take."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.staging import stage, unstage
from .graph import Graph, arcs

WAVE_BYTES = 256 << 20
BUCKET_BYTES = 16 << 20
BLOCK = 2_000_000
_COUNTS = pa.schema([("id", pa.int64()), ("n", pa.int64())])


def neighbour_lists(edges: DataFrame, both: bool = False) -> DataFrame:
    """id, out: the larger neighbours (with ``both`` all of them) of edges u, v or ranked ones lo, hi, sorted by id."""
    a = arcs(edges) if both else edges.toDF("src", "dst")
    return a.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("out"))


def givers(lists: DataFrame, both: bool = False) -> DataFrame:
    """id, out, takers: each list with the ends of edges that it is sent to, as theirs are longer (or equal, told apart by id). An end without a
    list closes nothing."""
    sizes = lists.select(F.col("id").alias("y"), F.size("out").alias("ny"))
    pairs = lists.select(F.col("id").alias("x"), F.size("out").alias("nx"), F.explode("out").alias("y"))
    pairs = (pairs.filter("x < y") if both else pairs).join(sizes, "y")
    give = F.col("nx") <= F.col("ny")
    pairs = pairs.select(F.when(give, F.col("x")).otherwise(F.col("y")).alias("id"), F.when(give, F.col("y")).otherwise(F.col("x")).alias("taker"))
    return lists.join(pairs.groupBy("id").agg(F.collect_list("taker").alias("takers")), "id").select("id", "out", "takers")


def flat_list(table: pa.Table, column: str) -> tuple[np.ndarray, np.ndarray]:
    """A list column's values and lengths."""
    c = table.column(column)
    return pc.list_flatten(c).to_numpy(), pc.list_value_length(c).to_numpy().astype(np.int64)


def met(left: pa.Table, right: pa.Table):
    """taker, giver, out on the left and id, out on the right -> (giver, taker, z) of every z in both lists, in blocks."""
    if not left.num_rows or not right.num_rows:
        return
    ids = right.column("id").to_numpy()
    order = np.argsort(ids)
    right = right.take(pa.array(order))
    ids = ids[order]
    own, n_own = flat_list(right, "out")
    taker, giver = left.column("taker").to_numpy(), left.column("giver").to_numpy()
    order = np.argsort(taker, kind="stable")
    left, taker, giver = left.take(pa.array(order)), taker[order], giver[order]
    z, n_z = flat_list(left, "out")
    names = None
    least, span = int(own.min()), int(own.max()) - int(own.min()) + 1
    if span * len(ids) >= 1 << 62:  # ids too far apart for a code of list and node: their places instead
        names = np.unique(own)
        least, span = 0, len(names)
    place = (lambda x: np.searchsorted(names, x)) if names is not None else (lambda x: x - least)
    code = np.repeat(np.arange(len(ids)), n_own) * span + place(own)
    at = np.searchsorted(ids, taker)
    ends = np.cumsum(n_z)
    row = 0
    while row < len(taker):
        begin = int(ends[row - 1]) if row else 0
        stop = max(row + 1, int(np.searchsorted(ends, begin + BLOCK, "right")))
        rows, some = np.repeat(np.arange(row, stop), n_z[row:stop]), z[begin : int(ends[stop - 1])]
        known = (some >= own.min()) & (some <= own.max())
        if names is not None:
            known &= names[np.minimum(np.searchsorted(names, some), len(names) - 1)] == some
        rows, some = rows[known], some[known]
        want = at[rows] * span + place(some)
        hit = code[np.minimum(np.searchsorted(code, want), len(code) - 1)] == want
        yield giver[rows[hit]], taker[rows[hit]], some[hit]
        row = stop


def _total(left: pa.Table, right: pa.Table) -> pa.Table:
    return pa.table({"id": pa.array([0], pa.int64()), "n": pa.array([sum(len(z) for _, _, z in met(left, right))], pa.int64())})


def _corners(left: pa.Table, right: pa.Table) -> pa.Table:
    found = [np.unique(np.concatenate(t), return_counts=True) for t in met(left, right)]
    if not found:
        return _COUNTS.empty_table()
    ids, inverse = np.unique(np.concatenate([i for i, _ in found]), return_inverse=True)
    n = np.bincount(inverse, np.concatenate([c for _, c in found]), len(ids)).astype(np.int64)
    return pa.Table.from_arrays([pa.array(ids), pa.array(n)], schema=_COUNTS)


def _waves(lists: DataFrame, run, both: bool, wave_bytes: int) -> DataFrame:
    """id, n of all waves; ``lists`` is staged."""
    spark = lists.sparkSession
    given = stage(givers(lists, both), compression="zstd", free=True)
    sent, m = given.agg(F.coalesce(F.sum(F.size("out").cast("long") * F.size("takers")), F.lit(0)), F.coalesce(F.sum(F.size("takers")), F.lit(0))).first()
    waves = max(1, -(-8 * sent // max(wave_bytes, 16 * m)))
    buckets = max(spark.sparkContext.defaultParallelism, -(-8 * sent // (waves * BUCKET_BYTES)))
    bucket = lambda c: F.pmod(F.xxhash64(c), F.lit(waves * buckets)).alias("bucket")
    mine = lambda w: F.pmod("bucket", F.lit(waves)) == w
    done = []
    for w in range(waves):
        left = given.select(F.explode("takers").alias("taker"), F.col("id").alias("giver"), "out").select(bucket("taker"), "taker", "giver", "out").filter(mine(w))
        right = lists.select(bucket("id"), "id", "out").filter(mine(w))
        c = left.groupBy("bucket").cogroup(right.groupBy("bucket")).applyInArrow(lambda a, b: run(a, b), "id long, n long")
        done.append(stage(c.groupBy("id").agg(F.sum("n").alias("n")), compression="zstd", free=True))
    unstage(given)
    return reduce(DataFrame.unionByName, done)


def count_by_lists(g: Graph, both: bool = False, wave_bytes: int = WAVE_BYTES, ranked: DataFrame | None = None) -> DataFrame:
    """triangles, one row. By default x < y < z by ids, with ``ranked`` (lo, hi) by the order that these point along. With ``both`` whole neighbourhoods meet: every node pivots over all its neighbours, so each
    triangle is closed at its three corners (seen once on each of its edges)."""
    lists = stage(neighbour_lists(g.edges if ranked is None else ranked.select("lo", "hi"), both), compression="zstd", free=True)
    n = _waves(lists, _total, both, wave_bytes)
    unstage(lists)
    return n.agg(F.expr(f"coalesce(sum(n), 0) div {3 if both else 1}").alias("triangles"))


def counts_by_lists(g: Graph, wave_bytes: int = WAVE_BYTES) -> tuple[DataFrame, DataFrame]:
    """(id, degree) and (id, triangles) of the nodes of edges, and of those in triangles."""
    lists = stage(neighbour_lists(g.edges), compression="zstd", free=True)
    ends = F.concat(F.array(F.struct("id", F.size("out").cast("long").alias("n"))), F.transform("out", lambda y: F.struct(y.alias("id"), F.lit(1).cast("long").alias("n"))))
    degree = stage(lists.select(F.inline(ends)).groupBy("id").agg(F.sum("n").alias("degree")), compression="zstd", free=True)
    n = _waves(lists, _corners, False, wave_bytes)
    unstage(lists)
    return degree, n.groupBy("id").agg(F.sum("n").alias("triangles"))
