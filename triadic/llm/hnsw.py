"""Approximate nearest neighbours by inner product: a hierarchical navigable small-world graph for each shard.

Nodes of a shard are numbered by falling level, so that level l holds exactly its first n_l nodes, and each level is one
flat array of neighbour numbers (n_l x width, -1 for none). Nodes are inserted in batches: a batch searches the graph of
all nodes before it, sees its own members by brute force, links to a diverse choice of what it found, and is
linked back under the same choice. Searches of many queries run in lockstep, so the work is array work throughout.

Inner products become nearness on a sphere by one more component that brings all vectors of a graph to equal length. Vectors far longer than
the median (eight times; the tenth that is longest at most) would make all others look alike there: they stay out of the graph, and every
query is compared with them. Equal vectors are one node with a list of ids, so that large groups of copies neither flood the graph nor lose a tie.

All rows are indexed; each shard returns its best for each query, scored in double precision on the original vectors, and
the shards' results are merged. Shards grow with the square root of the rows up to a size of their own (``shard_bytes``), so a build task's size is bounded; the
graphs are staged as rows.

Defined cases: vectors that are null, empty, zero or hold null or non-finite components take no part, as queries or
candidates; rows that share a query's vec_id are its own and no candidates for it, and of such rows the one with the least vector asks; shorter
vectors count as padded with zeros, whatever the shard. Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import vectors as V
from .staging import staged
from .textkit import mix


def _select(q_sim: np.ndarray, cand: np.ndarray, x: np.ndarray, m: int) -> np.ndarray:
    """For each row of candidates (sorted by falling similarity, -1 for none) up to m numbers: first those nearer to the
    node than to any already taken, then the nearest of the others."""
    b, c = cand.shape
    real = cand >= 0
    vecs = x[np.maximum(cand, 0)]
    gram = vecs @ vecs.transpose(0, 2, 1)
    taken = np.zeros((b, c), bool)
    count = np.zeros(b, np.int64)
    for r in range(c):
        crowded = (taken & (gram[:, r] >= q_sim[:, r : r + 1])).any(axis=1)
        ok = real[:, r] & ~crowded & (count < m)
        taken[:, r] = ok
        count += ok
    # fill up to half of the room with the nearest that were passed over
    order = np.argsort(~taken * 2 + ~real * 2, axis=1, kind="stable")[:, :m]
    out = np.take_along_axis(cand, order, 1)
    room = np.maximum(count, m // 2)[:, None] > np.arange(out.shape[1])[None, :]
    return np.where(room, out, -1)


class Graph:
    def __init__(self, x: np.ndarray, levels: list[np.ndarray]):
        self.x, self.levels = x, levels

    def beam(self, q: np.ndarray, level: int, entry: np.ndarray, ef: int, n: int, at_once: int = 4) -> tuple[np.ndarray, np.ndarray]:
        """Lockstep best-first searches among the first n nodes: (similarities, nodes), sorted, -1 for none."""
        links, b = self.levels[level], len(q)
        seen = np.zeros((b, n + 1), bool)
        rows = np.arange(b)[:, None]
        width = max(ef, entry.shape[1])
        node = np.full((b, width), -1)
        sim = np.full((b, width), -np.inf, np.float32)
        node[:, : entry.shape[1]] = entry
        sim[:, : entry.shape[1]] = np.where(entry >= 0, np.einsum("bd,bed->be", q, self.x[entry]), -np.inf)
        seen[rows, entry] = True
        seen[:, n] = False  # -1 lands there
        order = np.argsort(-sim, axis=1, kind="stable")
        node, sim = np.take_along_axis(node, order, 1), np.take_along_axis(sim, order, 1)
        done = node < 0
        live = np.arange(b)
        while len(live):
            todo = ~done[live]
            pick = np.argsort(~todo, axis=1, kind="stable")[:, :at_once]  # the best not yet expanded
            chosen = np.take_along_axis(todo, pick, 1)
            some = chosen[:, 0]
            live, pick, chosen = live[some], pick[some], chosen[some]
            if not len(live):
                break
            here = live[:, None]
            done[here, pick] = True
            near = links[np.where(chosen, node[here, pick], 0)]
            near = np.where(chosen[:, :, None], near, -1).reshape(len(live), -1)
            near = np.where(near < n, near, -1)
            fresh = (near >= 0) & ~seen[here, near]
            seen[here, near] = True
            seen[:, n] = False
            # the same node may come from several lists at once: keep one
            o = np.argsort(near, axis=1, kind="stable")
            s = np.take_along_axis(near, o, 1)
            again = np.zeros_like(fresh)
            np.put_along_axis(again, o[:, 1:], s[:, 1:] == s[:, :-1], 1)
            fresh &= ~again
            most = int(fresh.sum(axis=1).max())
            if not most:
                continue
            o = np.argsort(~fresh, axis=1, kind="stable")[:, :most]
            near, fresh = np.take_along_axis(near, o, 1), np.take_along_axis(fresh, o, 1)
            got = np.where(fresh, np.einsum("bd,bed->be", q[live], self.x[np.maximum(near, 0)]), -np.inf).astype(np.float32)
            all_sim = np.concatenate([sim[live], got], 1)
            all_node = np.concatenate([node[live], np.where(fresh, near, -1)], 1)
            all_done = np.concatenate([done[live], ~fresh], 1)
            o = np.argsort(-all_sim, axis=1, kind="stable")[:, :width]
            sim[live], node[live], done[live] = np.take_along_axis(all_sim, o, 1), np.take_along_axis(all_node, o, 1), np.take_along_axis(all_done, o, 1)
        return sim[:, :ef], node[:, :ef]

    def descend(self, q: np.ndarray, to: int, n: int) -> np.ndarray:
        """Entry nodes for a level: a narrow search through the levels above it."""
        entry = np.zeros((len(q), 1), np.int64)
        for level in range(len(self.levels) - 1, to, -1):
            top = min(n, len(self.levels[level]))
            entry = self.beam(q, level, entry, 4, top)[1]
        return entry


def build(x: np.ndarray, m: int = 16, ef: int = 96, seed: int = 9) -> tuple[Graph, np.ndarray]:
    """The graph of the rows of x (float32), and the row of each node."""
    n = len(x)
    u = (mix(np.arange(n, dtype=np.uint64) + np.uint64(seed << 32)) >> np.uint64(11)).astype(np.float64) / 2**53
    level = np.minimum((-np.log(u + 1e-300) / np.log(m)).astype(np.int64), 6)
    order = np.argsort(-level, kind="stable")
    x, level = np.ascontiguousarray(x[order]), level[order]
    counts = [int((level >= k).sum()) for k in range(int(level.max(initial=0)) + 1)]
    graph = Graph(x, [np.full((c, m if k else 2 * m), -1, np.int64) for k, c in enumerate(counts)])
    for k in range(len(counts) - 1, -1, -1):
        links, width = graph.levels[k], graph.levels[k].shape[1]
        at = 0
        while at < counts[k]:
            upto = min(counts[k], at + max(32, min(256, at)))
            new = np.arange(at, upto)
            q = x[new]
            own = q @ q.T
            np.fill_diagonal(own, -np.inf)
            sim, node = own, np.broadcast_to(new, own.shape)
            if at:
                s, c = graph.beam(q, k, graph.descend(q, k, at), ef, at)
                sim, node = np.concatenate([s, sim], 1), np.concatenate([c, node], 1)
            o = np.argsort(-sim, axis=1, kind="stable")[:, : max(ef // 2, 2 * m)]
            sim, node = np.take_along_axis(sim, o, 1), np.take_along_axis(node, o, 1)
            node = np.where(np.isfinite(sim), node, -1)
            links[new, :m] = _padded(_select(sim, node, x, m), m)
            _link_back(links, x, new, m, width)
            at = upto
    return graph, order


def _padded(a: np.ndarray, width: int) -> np.ndarray:
    return np.pad(a, ((0, 0), (0, width - a.shape[1])), constant_values=-1)


def _link_back(links: np.ndarray, x: np.ndarray, new: np.ndarray, m: int, width: int) -> None:
    src, dst = np.repeat(new, m), links[new, :m].ravel()
    src, dst = src[dst >= 0], dst[dst >= 0]
    have = (links[dst] == src[:, None]).any(axis=1)
    src, dst = src[~have], dst[~have]
    o = np.argsort(dst, kind="stable")
    src, dst = src[o], dst[o]
    heads, first, size = np.unique(dst, return_index=True, return_counts=True)
    for i in range(0, len(heads), 512):
        h, f, c = heads[i : i + 512], first[i : i + 512], size[i : i + 512]
        extra = np.full((len(h), int(c.max())), -1)
        row = np.repeat(np.arange(len(h)), c)
        extra[row, np.arange(len(row)) - np.repeat(np.append(0, np.cumsum(c))[:-1], c)] = src[f[0] : f[-1] + c[-1]]
        cand = np.concatenate([links[h], extra], 1)
        sim = np.where(cand >= 0, np.einsum("bd,bed->be", x[h], x[np.maximum(cand, 0)]), -np.inf)
        o = np.argsort(-sim, axis=1, kind="stable")
        cand, sim = np.take_along_axis(cand, o, 1), np.take_along_axis(sim, o, 1)
        few = (cand >= 0).sum(axis=1) <= width
        out = cand[:, :width].copy()
        if (~few).any():
            out[~few] = _padded(_select(sim[~few], cand[~few], x, width), width)
        links[h] = out


INDEX = "shard int, dims int, nodes binary, ids binary, id_counts binary, original binary, level_sizes binary, neighbours binary"
_INDEX = pa.schema([("shard", pa.int32()), ("dims", pa.int32())] + [(c, pa.binary()) for c in ("nodes", "ids", "id_counts", "original", "level_sizes", "neighbours")])


def _on_sphere(v: np.ndarray) -> np.ndarray:
    v = v / max(1e-300, np.abs(v).max(initial=0))  # squares neither overflow nor vanish
    norm = (v * v).sum(axis=1)
    most = norm.max(initial=0)
    return (np.concatenate([v, np.sqrt(np.maximum(0, most - norm))[:, None]], 1) / np.sqrt(max(1e-300, most))).astype(np.float32)


def _giants(v: np.ndarray) -> np.ndarray:
    """Rows far longer than the median."""
    top = np.abs(v).max(axis=1)  # of each row, so that squares neither overflow nor vanish
    norm = np.sqrt(((v / top[:, None]) ** 2).sum(axis=1)) * top
    out = norm > 8 * np.median(norm)
    if out.sum() > len(v) // 10:
        out &= norm > np.partition(norm, len(v) - 1 - len(v) // 10)[len(v) - 1 - len(v) // 10]
    return out


def _build_shard(m: int, ef: int):
    def run(table: pa.Table) -> pa.Table:
        ids, v = table.column("vec_id").to_numpy(), V.matrix(table.column("v"))
        o = np.lexsort((ids, *v.T[::-1]))
        ids, v = ids[o], v[o]
        new = np.append(True, (v[1:] != v[:-1]).any(axis=1))
        head = np.flatnonzero(new)
        counts = np.diff(np.append(head, len(ids)))
        v = v[head]
        giant = _giants(v)
        rest = np.flatnonzero(~giant)
        graph, order = build(_on_sphere(v[rest]), m, ef)
        nodes = np.append(rest[order], np.flatnonzero(giant))  # those of the graph first
        row = (
            table.column("shard")[0].as_py(), v.shape[1], nodes.astype("<i4").tobytes(), ids.astype("<i8").tobytes(), counts.astype("<i4").tobytes(), v.tobytes(),
            np.array([a.shape for a in graph.levels], "<i4").tobytes(), b"".join(a.astype("<i4").tobytes() for a in graph.levels),
        )
        return pa.Table.from_arrays([pa.array([c], f.type) for c, f in zip(row, _INDEX, strict=True)], schema=_INDEX)

    return run


class Shard:
    """A shard's row: the graph, its original vectors and the ids of each node."""

    def __init__(self, row: dict):
        order = np.frombuffer(row["nodes"], "<i4").astype(np.int64)
        v = np.frombuffer(row["original"]).reshape(-1, row["dims"])
        counts = np.frombuffer(row["id_counts"], "<i4").astype(np.int64)
        ends = np.cumsum(counts)
        self.v, self.count, self.begin = v[order], counts[order], (ends - counts)[order]
        self.ids = np.frombuffer(row["ids"], "<i8")
        flat, levels, at = np.frombuffer(row["neighbours"], "<i4"), [], 0
        for a, b in np.frombuffer(row["level_sizes"], "<i4").reshape(-1, 2).tolist():
            levels.append(flat[at : at + a * b].reshape(a, b).astype(np.int64))
            at += a * b
        self.graph = Graph(_on_sphere(self.v[: len(levels[0])]), levels)

    def search(self, q_ids: np.ndarray, q: np.ndarray, k: int, ef: int, batch: int = 128) -> list[tuple[int, np.ndarray, np.ndarray]]:
        """(query, vec_ids, scores) of the shard's best k other rows."""
        out = []
        n, width = len(self.graph.x), self.graph.x.shape[1] - 1
        q, v = V.same_width(q, self.v)
        giants = np.arange(n, len(v))
        for i in range(0, len(q), batch):
            part = q[i : i + batch]
            # components that no vector of the shard has don't count in the graph
            unit = np.zeros((len(part), width + 1), np.float32)
            head = part[:, :width] / np.maximum(1e-300, np.abs(part[:, :width]).max(axis=1, initial=0))[:, None]
            unit[:, : head.shape[1]] = head / np.maximum(1e-300, np.sqrt((head * head).sum(axis=1)))[:, None]
            _, nodes = self.graph.beam(unit, 0, self.graph.descend(unit, 0, n), min(ef, n), n)
            for j, found in enumerate(nodes):
                found = np.append(found[found >= 0], giants)
                score = v[found] @ part[j]
                # every node found stands for at most k + 1 of its ids, the smallest
                c = np.minimum(self.count[found], k + 1)
                at = np.repeat(self.begin[found] - np.append(0, np.cumsum(c))[:-1], c) + np.arange(c.sum())
                ids, s = self.ids[at], np.repeat(score, c)
                other = ids != q_ids[i + j]
                ids, s = ids[other], s[other]
                top = V.best(s, ids, k)
                out.append((int(q_ids[i + j]), ids[top], s[top]))
        return out


def index(table: DataFrame, shard_rows: int | None = None, m: int = 16, ef: int = 96, shard_bytes: int = 32 << 20) -> tuple[DataFrame, int, int]:
    """The staged index, a row for each shard, the number of shards, and the rows that a task holds at most."""
    rows = V.clean(table).filter(F.exists("v", lambda x: x != 0))
    rows, n, most = V.sharded(rows, shard_rows, shard_bytes)
    return staged(rows.groupBy("shard").applyInArrow(_build_shard(m, ef), INDEX), "graphs"), n, most


def _search(k: int, ef: int):
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        found = []
        if left.num_rows and right.num_rows:
            found = Shard(left.to_pylist()[0]).search(right.column("query_id").to_numpy(), V.matrix(right.column("q")), k, ef)
        if not found:
            return schema.empty_table()
        return pa.Table.from_arrays([pa.array(np.repeat([f[0] for f in found], [len(f[1]) for f in found])), pa.array(np.concatenate([f[1] for f in found])), pa.array(np.concatenate([f[2] for f in found]))], schema=schema)

    return run


def nearest(table: DataFrame, is_query: Column, k: int = 20, ef: int = 200, shard_rows: int | None = None, m: int = 16, ef_build: int = 96, block_rows: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score for the rows (of the same table) that is_query picks."""
    graphs, n, most = index(table, shard_rows, m, ef_build)
    queries = V.asked(V.clean(table).filter(F.exists("v", lambda x: x != 0)), is_query)
    asked, n_blocks = V.to_all_shards(queries, n, block_rows or most)
    left = graphs.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))))
    keys = ["shard", "block"]
    hits = left.groupBy(*keys).cogroup(asked.groupBy(*keys)).applyInArrow(_search(k, ef), V.HITS.format("double"))
    return V.merged(hits, k)
