"""Other small subgraphs: direct plans, and the part method on subsets of h parts."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal
from functools import reduce
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.staging import stage, unstage
from .graph import Graph, arcs
from .kernels import ragged, ranked_pivot
from .lists import WAVE_BYTES, flat_list, neighbour_lists
from .parts import part_of, with_parts
from .pivot import MAX_FULL_WEDGES, guarded_wedges, triangles

NODES = {"wedge": 3, "triangle": 3, "c4": 4, "k4": 4, "k23": 5}
BLOCK = 500_000


def common_neighbours(g: Graph, max_wedges: int | None = MAX_FULL_WEDGES) -> DataFrame:
    """a < b with c > 0 common neighbours; the count is pre-aggregated before its shuffle. All wedges are built: guarded."""
    return guarded_wedges(g, max_wedges).groupBy("a", "b").agg(F.count(F.lit(1)).alias("c"))


def count_k23(g: Graph, max_wedges: int | None = None) -> DataFrame:
    """Two nodes and any three of their common neighbours, induced or not. Common neighbours are counted in arrays, end by end, without a limit;
    with ``max_wedges`` wedges are rows, up to so many."""
    if max_wedges is None:
        return over_common_neighbours(g, lambda c: c * (c - 1) * (c - 2) // 6)
    c = F.sum(F.expr("c * (c - 1) * (c - 2) div 6"))
    return common_neighbours(g, max_wedges).agg(F.coalesce(c, F.lit(0)).cast("long").alias("count"))


def over_common_neighbours(g: Graph, of) -> DataFrame:
    """count: the sum of of(c) over all pairs of nodes with c > 0 common neighbours. Nodes are dealt to buckets; a list of neighbours goes once to
    each bucket that holds some of them, with their places, and the bucket counts what follows them, a block of ends at a time. The lists are
    sent in waves of buckets."""
    spark = g.edges.sparkSession
    lists = stage(neighbour_lists(g.edges, both=True).filter(F.size("out") > 1), compression="zstd", free=True)
    arcs_n = lists.agg(F.coalesce(F.sum(F.size("out")), F.lit(0))).first()[0]
    buckets = max(2 * spark.sparkContext.defaultParallelism, -(-arcs_n // 1_000_000))
    # lists are sent to each bucket at most, and once for each of their nodes at most
    sent = lists.agg(F.coalesce(F.sum(F.size("out").cast("long") * F.least(F.size("out"), F.lit(buckets))), F.lit(0))).first()[0]
    waves = max(1, min(buckets, -(-8 * sent // max(2 * WAVE_BYTES, 16 * arcs_n))))
    each = F.transform("out", lambda x: F.pmod(F.xxhash64(x), F.lit(buckets)).cast("int"))
    done = []
    for w in range(waves):
        mine = lists.select("out", each.alias("to")).select("out", "to", F.explode(F.filter(F.array_distinct("to"), lambda b: F.pmod(b, F.lit(waves)) == w)).alias("bucket"))
        at = F.expr("filter(transform(to, (b, i) -> if(b = bucket, i, -1)), i -> i >= 0)").alias("at")
        n = mine.select("bucket", "out", at).groupBy("bucket").applyInArrow(lambda t: _codegrees(t, of), "n decimal(38,0)")
        done.append(stage(n.agg(F.sum("n").alias("n")), compression="zstd", free=True))
    unstage(lists)
    return reduce(DataFrame.unionByName, done).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("count"))


def _codegrees(table: pa.Table, of) -> pa.Table:
    """Lists (out, sorted) and places in them (at): of(c) summed over the pairs of a node at a place and one after it in c of the lists."""
    out, n_out = flat_list(table, "out")
    at, n_at = flat_list(table, "at")
    ends = np.cumsum(n_out)
    row = np.repeat(np.arange(len(n_out)), n_at)
    where = (ends - n_out)[row] + at
    ids, node = np.unique(out, return_inverse=True)
    size = ends[row] - where - 1
    o = np.argsort(node[where], kind="stable")
    where, size = where[o], size[o]
    head = node[where]
    starts = np.concatenate([np.flatnonzero(np.diff(head, prepend=-1)), [len(head)]])  # of each end
    upto = np.concatenate([[0], np.cumsum(size)])[starts]
    total, p = 0, 0
    while p < len(starts) - 1:
        stop = max(p + 1, int(np.searchsorted(upto, upto[p] + BLOCK, "right")) - 1)
        t = slice(starts[p], starts[stop])
        code = np.repeat(head[t] * np.int64(len(ids)), size[t]) + node[ragged(where[t] + 1, size[t])]
        code.sort()
        c = np.diff(np.flatnonzero(np.concatenate([[True], code[1:] != code[:-1], [True]]))) if len(code) else code
        total += int(of(c).sum())
        p = stop
    return pa.table({"n": pa.array([Decimal(total)], pa.decimal128(38, 0))})


def headed_wedges(g: Graph) -> DataFrame:
    """head, far: the ends of wedges of which the head ranks above the pivot and the far end: sqrt(2m) heads at most for each of a
    node's neighbours, so O(m ** 1.5) wedges whatever the degrees."""
    r = g.ranked
    up = r.select(F.col("lo").alias("pivot"), F.col("hi").alias("head"), F.col("hi_deg").alias("head_deg"))
    down = r.select(F.col("hi").alias("pivot"), F.col("lo").alias("far"))  # the far end ranks below the pivot, hence below the head
    side = r.select(F.col("lo").alias("pivot"), F.col("hi").alias("far"), F.col("hi_deg").alias("far_deg"))
    below = (F.col("far_deg") < F.col("head_deg")) | ((F.col("far_deg") == F.col("head_deg")) & (F.col("far") < F.col("head")))
    return up.join(down, "pivot").select("head", "far").unionByName(up.join(side, "pivot").filter(below).select("head", "far"))


def count_c4(g: Graph) -> DataFrame:
    """Cycles of four: each is seen once, from the node of highest rank, as two wedges to the opposite node."""
    c = headed_wedges(g).groupBy("head", "far").agg(F.count(F.lit(1)).alias("c"))
    return c.agg(F.expr("coalesce(sum(c * (c - 1) div 2), 0)").cast("long").alias("count"))


def count_k4(g: Graph) -> DataFrame:
    """Cliques of four: triangles (x, y, z) with a larger node w that all three reach."""
    t, e = triangles(g), g.ranked.select("lo", "hi")
    up = t.join(e.select(F.col("lo").alias("x"), F.col("hi").alias("w")), "x").join(e.select(F.col("lo").alias("y"), F.col("hi").alias("w")), ["y", "w"])
    return up.join(e.select(F.col("lo").alias("z"), F.col("hi").alias("w")), ["z", "w"]).agg(F.count(F.lit(1)).alias("count"))


def count_wedges(g: Graph) -> DataFrame:
    return arcs(g.edges).groupBy("src").count().agg(F.coalesce(F.sum(F.expr("count * (count - 1) div 2")), F.lit(0)).cast("long").alias("count"))


def _later(end: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All (i, j) with i < j < end[i], in blocks."""
    todo = np.maximum(end - np.arange(len(end)) - 1, 0)
    upto = np.cumsum(todo)
    at = 0
    while at < len(end):
        stop = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + BLOCK, "right")))
        i = np.arange(at, stop)
        yield np.repeat(i, todo[i]), ragged(i + 1, todo[i])
        at = stop


def _slices(size: np.ndarray) -> Iterator[slice]:
    """Slices of rows that unfold to so many others, in blocks."""
    upto = np.concatenate([[0], np.cumsum(size)])
    at = 0
    while at < len(size):
        stop = max(at + 1, int(np.searchsorted(upto, upto[at] + BLOCK, "right")) - 1)
        yield slice(at, stop)
        at = stop


def _has(code: np.ndarray, a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    want = np.minimum(a, b) * np.int64(n) + np.maximum(a, b)
    return code[np.minimum(np.searchsorted(code, want), len(code) - 1)] == want


def occurrences(motif: str, u: np.ndarray, v: np.ndarray) -> Iterator[np.ndarray]:
    """The motif's occurrences in a small subgraph, in blocks of rows of nodes."""
    if not len(u):
        return
    if motif == "triangle":
        yield np.stack(ranked_pivot(u, v), 1)
        return
    ids, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    n = len(ids)
    a, b = flat[: len(u)], flat[len(u) :]
    code = np.unique(np.minimum(a, b) * np.int64(n) + np.maximum(a, b))
    lo, hi = code // n, code % n
    if motif == "k4":
        x, y, z = (np.searchsorted(ids, c) for c in ranked_pivot(u, v))
        x, y, z = np.sort(np.stack([x, y, z]), axis=0)
        begin, end = np.searchsorted(lo, z, "left"), np.searchsorted(lo, z, "right")
        for t in _slices(end - begin):  # a fourth node above the largest
            k = np.repeat(np.arange(t.start, t.stop), (end - begin)[t])
            w = hi[ragged(begin[t], (end - begin)[t])]
            ok = _has(code, x[k], w, n) & _has(code, y[k], w, n)
            yield ids[np.stack([x[k][ok], y[k][ok], z[k][ok], w[ok]], 1)]
        return
    src, dst = np.concatenate([lo, hi]), np.concatenate([hi, lo])
    del u, v, a, b, flat, code, lo, hi
    code = np.sort(src * np.int64(n) + dst)
    src, dst = code // n, code % n
    del code
    if motif == "wedge":
        for i, j in _later(np.searchsorted(src, src, "right")):
            yield ids[np.stack([src[i], dst[i], dst[j]], 1)]
        return
    for mid, ends in _wedges_by_end(src, dst, n):
        last = np.searchsorted(ends, ends, "right")
        for i, j in _later(last):
            first, second = ends[i] // n, ends[i] % n
            if motif == "c4":
                once = first < mid[i]  # a cycle has two diagonals
                yield ids[np.stack([first, second, mid[i], mid[j]], 1)[once]]
                continue
            more = last[j] - j - 1
            for t in _slices(more):
                k = np.repeat(np.arange(t.start, t.stop), more[t])
                yield ids[np.stack([first[k], second[k], mid[i[k]], mid[j[k]], mid[ragged(j[t] + 1, more[t])]], 1)]


def _wedges_by_end(src: np.ndarray, dst: np.ndarray, n: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Wedges p < q of arcs sorted by (src, dst), as (mid, p * n + q) sorted by ends and middle: a block holds all wedges of its ends p."""
    begin = np.searchsorted(src, np.arange(n + 1))
    # an arc (p, mid) reaches the arcs of mid beyond p
    back = np.searchsorted(src * np.int64(n) + dst, dst * np.int64(n) + src) + 1
    size = begin[dst + 1] - back
    upto = np.concatenate([[0], np.cumsum(size)])[begin]
    p = 0
    while p < n:
        stop = max(p + 1, int(np.searchsorted(upto, upto[p] + BLOCK, "right")) - 1)
        t = slice(begin[p], begin[stop])
        far = dst[ragged(back[t], size[t])]
        mid, ends = np.repeat(dst[t], size[t]), np.repeat(src[t] * np.int64(n), size[t]) + far
        o = np.argsort(ends, kind="stable")  # of each end, middles come in order already
        yield mid[o], ends[o]
        p = stop


def count_motif(g: Graph, motif: str, rho: int) -> DataFrame:
    """motif, count by the part method: every h of rho parts make a subgraph; an occurrence with d distinct parts lies in
    C(rho - d, h - d) of them, so counts are kept by d and divided once."""
    h = NODES[motif]
    if rho < h:
        raise ValueError(f"rho must be {h} or more for {motif}")
    schema = pa.schema([("d", pa.int32()), ("n", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        n = np.zeros(h + 1, np.int64)
        for rows in occurrences(motif, table.column("u").to_numpy(), table.column("v").to_numpy()):
            p = np.sort(part_of(rows, rho), axis=1)
            n += np.bincount(1 + (p[:, 1:] != p[:, :-1]).sum(axis=1), minlength=h + 1)
        return pa.Table.from_arrays([pa.array(np.arange(1, h + 1), pa.int32()), pa.array(n[1:])], schema=schema)

    # which subsets hold a pair of parts: rho squared rows, each subset told by its parts' bits
    rest = lambda have: combinations([x for x in range(rho) if x not in have], h - len(have))
    rows = [(i, j, [sum(1 << x for x in {i, j, *more}) for more in rest({i, j})]) for i in range(rho) for j in range(rho)]
    subsets = g.edges.sparkSession.createDataFrame(rows, "pu int, pv int, keys array<long>")
    e = with_parts(g.edges, rho).join(F.broadcast(subsets), ["pu", "pv"]).select(F.explode("keys").alias("key"), "u", "v")
    s = e.groupBy("key").applyInArrow(run, "d int, n long").groupBy("d").agg(F.sum("n").alias("n"))
    weight = F.element_at(F.array(*[F.lit(comb(rho - d, h - d)) for d in range(1, h + 1)]), F.col("d"))
    return s.select((F.expr("n") / weight).cast("long").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("count")).select(F.lit(motif).alias("motif"), "count")
