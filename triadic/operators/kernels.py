"""Triangle counters for one subgraph held in arrays: (u, v) -> (x, y, z), each triangle once. Any callable of this
form can stand in for them."""

from __future__ import annotations

import numpy as np

BLOCK = 1_000_000
COLUMNS = 4096


def ragged(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The positions begin[i], begin[i] + 1, ... of each i in turn."""
    ends = np.cumsum(size)
    return np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(begin - (ends - size), size)


def _relabelled(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """ids by rank, and the edges' smaller and larger ranks, sorted."""
    ids, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    degree = np.bincount(flat, minlength=len(ids))
    order = np.lexsort((ids, degree))
    rank = np.empty(len(ids), np.int64)
    rank[order] = np.arange(len(ids))
    a, b = rank[flat[: len(u)]], rank[flat[len(u) :]]
    lo, hi = np.minimum(a, b), np.maximum(a, b)
    code = np.unique(lo * np.int64(len(ids)) + hi)
    return ids[order], code // len(ids), code % len(ids)


def _closed(n: int, lo: np.ndarray, hi: np.ndarray, first: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, ...]:
    """Pairs (i, j) of positions i < j < end[i] in the neighbour array whose values are an edge, in blocks."""
    code = lo * np.int64(n) + hi
    parts: list[tuple[np.ndarray, np.ndarray]] = []
    todo = end - np.arange(len(end)) - 1
    cuts = np.searchsorted(np.cumsum(todo), np.arange(BLOCK, int(todo.sum()) + BLOCK, BLOCK), "right")
    at = 0
    for c in [*cuts.tolist(), len(todo)]:
        i = np.arange(at, max(at + 1, c) if at < len(todo) else at)
        at = int(i[-1]) + 1 if len(i) else at
        left = np.repeat(i, todo[i])
        right = ragged(i + 1, todo[i])
        a, b = first[left], first[right]
        want = np.minimum(a, b) * np.int64(n) + np.maximum(a, b)
        k = np.minimum(np.searchsorted(code, want), len(code) - 1)
        hit = code[k] == want
        parts.append((left[hit], right[hit]))
    return tuple(np.concatenate(p) for p in zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64),) * 2


def ranked_pivot(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of larger neighbours of each node: O(m ** 1.5)."""
    if not len(u):
        return (np.zeros(0, np.int64),) * 3
    ids, lo, hi = _relabelled(u, v)
    i, j = _closed(len(ids), lo, hi, hi, np.searchsorted(lo, lo, "right"))
    return ids[lo[i]], ids[hi[i]], ids[hi[j]]


def full_pivot(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs of all neighbours of each node: O(sum of squared degrees); a triangle is kept at its smallest corner."""
    if not len(u):
        return (np.zeros(0, np.int64),) * 3
    ids, lo, hi = _relabelled(u, v)
    src, dst = np.concatenate([lo, hi]), np.concatenate([hi, lo])
    order = np.lexsort((dst, src))
    src, dst = src[order], dst[order]
    i, j = _closed(len(ids), lo, hi, dst, np.searchsorted(src, src, "right"))
    keep = src[i] < np.minimum(dst[i], dst[j])
    return ids[src[i][keep]], ids[dst[i][keep]], ids[dst[j][keep]]


def bitset(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of a bit matrix and-ed for each edge, for dense subgraphs; a block of columns at a time, of the rows that have bits in it: as many
    as the edges into the block at most."""
    if not len(u):
        return (np.zeros(0, np.int64),) * 3
    ids, lo, hi = _relabelled(u, v)
    by = np.argsort(hi, kind="stable")
    cuts = np.searchsorted(hi[by], np.arange(0, len(ids) + COLUMNS, COLUMNS))
    out = [(np.zeros(0, np.int64),) * 3]
    row = np.full(len(ids), -1, np.int32)
    for k, (begin, end) in enumerate(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)):
        if begin == end:
            continue
        into = by[begin:end]
        have = np.unique(lo[into])
        row[have] = np.arange(len(have))
        words = np.zeros((len(have), -(-COLUMNS // 64)), np.uint64)
        column = (hi[into] - k * COLUMNS).astype(np.uint64)
        np.bitwise_or.at(words, (row[lo[into]], column >> np.uint64(6)), np.uint64(1) << (column & np.uint64(63)))
        for at in range(0, len(lo), BLOCK):  # edges with both rows in the block
            a, b = row[lo[at : at + BLOCK]], row[hi[at : at + BLOCK]]
            both = np.flatnonzero((a >= 0) & (b >= 0))
            if not len(both):
                continue
            for some in np.array_split(both, -(-len(both) // 4096)):
                met = words[a[some]] & words[b[some]]
                e, w = np.nonzero(met)
                i, bit = np.nonzero(np.unpackbits(met[e, w].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little"))
                out.append((lo[at + some[e[i]]], hi[at + some[e[i]]], k * COLUMNS + w[i] * 64 + bit))
        row[have] = -1
    x, y, z = (np.concatenate(c) for c in zip(*out, strict=True))
    return ids[x], ids[y], ids[z]


KERNELS = {"ranked": ranked_pivot, "full": full_pivot, "bitset": bitset}
