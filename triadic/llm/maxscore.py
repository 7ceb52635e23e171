"""Exact top-k by integer inner product, with MaxScore pruning over term-major postings.

A component is a term; its impact in a row is floor(scale * x). A shard stores for each term its postings (the impacts by row;
zero where the row lacks the term) and their least and greatest. For a query a term's contribution is at most
the greater of its weight times either bound. Terms are sorted by that bound: the last ones whose bounds sum to less than the
threshold (the k-th best score so far) are non-essential, since a row found in none of the others can't compete.
Essential postings are traversed; of the rows met, those whose partial score and the bounds still to come reach the threshold
are probed in the remaining terms, in falling order of bound, and dropped once they can't compete. Nothing that can reach the threshold
(ties included) is dropped, so the result is exact. Rows are traversed in blocks, so the threshold rises within a shard.

Arithmetic is in doubles where they are exact, else in 64-bit integers, and for rows or queries too large for those in Python's integers. A score
that no long holds reads as the nearest long; ranks follow the exact scores.

Shards and query blocks are cut by memory, so a task's size is fixed, and the copies that are sent fall with that size.

Defined cases: vectors that are null or hold null or non-finite components take no part; zero and empty vectors do (every score of an
empty one is 0). Rows that share a query's vec_id are its own; of such rows the one with the least vector asks. Shorter
vectors count as padded with zeros. Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import vectors as V

_EXACT = 1 << 52
_LONG = bytearray(b"\x80")


class Postings:
    def __init__(self, ids: np.ndarray, impacts: np.ndarray, block: int = 2048):
        """impacts: rows x terms, integers held in doubles (or in 64-bit integers where doubles would round)."""
        order = np.argsort(ids, kind="stable")
        self.ids = ids[order]
        self.by_row = impacts[order]
        self.blocks = []
        for a in range(0, len(ids), block):
            part = np.ascontiguousarray(self.by_row[a : a + block].T)
            self.blocks.append((a, part, part.min(axis=1), part.max(axis=1)))

    def search(self, query: np.ndarray, own: int, k: int) -> tuple[np.ndarray, np.ndarray, int]:
        """vec_ids and scores of the best k other rows, and how many postings were read."""
        held_ids, held = np.zeros(0, np.int64), np.zeros(0, query.dtype)
        read = 0
        for at, postings, low, high in self.blocks:
            ids = self.ids[at : at + postings.shape[1]]
            bound = np.maximum(query * low, query * high)
            order = np.argsort(-bound, kind="stable")
            rest = np.append(np.cumsum(bound[order][::-1])[::-1], 0)  # what terms from here on can add
            if len(held) < k:
                rows = np.arange(len(ids))
                score = query @ postings
                read += postings.size
            else:
                need = held[-1]
                n_essential = int(np.argmax(rest < need)) if (rest < need).any() else len(order)
                essential = order[:n_essential]
                score = query[essential] @ postings[essential]
                read += len(essential) * len(ids)
                rows = np.flatnonzero(score + rest[n_essential] >= need)
                score = score[rows]
                for a in range(n_essential, len(order), 8):
                    if not len(rows):
                        break
                    terms = order[a : a + 8]
                    score = score + self.by_row[at + rows][:, terms] @ query[terms]
                    read += len(terms) * len(rows)
                    on = score + rest[min(a + 8, len(order))] >= need
                    rows, score = rows[on], score[on]
            mine = ids[rows] != own
            held_ids, held = np.append(held_ids, ids[rows][mine]), np.append(held, score[mine])
            top = V.best(held, held_ids, k)
            held_ids, held = held_ids[top], held[top]
        return held_ids, held, read


def _whole(v: np.ndarray, impacts: np.ndarray, scale: int) -> np.ndarray:
    """Impacts as Python integers; where the product left the doubles, x itself is whole."""
    out = np.empty(v.shape, object)
    out.ravel()[:] = [int(y) if np.isfinite(y) else int(x) * scale for x, y in zip(v.ravel().tolist(), impacts.ravel().tolist(), strict=True)]
    return out


def _beyond(score: int) -> bytes | None:
    """For a score that no long holds, bytes in the order of the scores; those of longs would be _LONG."""
    if -(1 << 63) <= score < 1 << 63:
        return None
    n = (abs(score).bit_length() + 7) // 8
    if score > 0:
        return b"\xff" + n.to_bytes(2, "big") + score.to_bytes(n, "big")
    return b"\x00" + (0xFFFF - n).to_bytes(2, "big") + ((1 << 8 * n) - 1 + score).to_bytes(n, "big")


def _search(k: int, scale: int):
    schema = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64()), ("beyond", pa.binary())])

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return schema.empty_table()
        rows, q = V.same_width(V.matrix(left.column("v")), V.matrix(right.column("q")))
        with np.errstate(over="ignore"):
            x, y = np.floor(rows * scale), np.floor(q * scale)
        most = np.sqrt(2.0**62 / max(1, rows.shape[1]))  # below it sums stay within 64 bits
        large, large_q = (np.abs(x) >= most).any(axis=1), (np.abs(y) >= most).any(axis=1)
        ids, q_ids = left.column("vec_id").to_numpy(), right.column("query_id").to_numpy()
        out = []
        for a, b in ((False, False), (False, True), (True, False), (True, True)):
            r, s = np.flatnonzero(large == a), np.flatnonzero(large_q == b)
            if not len(r) or not len(s):
                continue
            if a or b:
                impacts, asked = _whole(rows[r], x[r], scale), _whole(q[s], y[s], scale)
            else:
                impacts, asked = x[r], y[s]
                if rows.shape[1] * max(1.0, np.abs(impacts).max(initial=0)) * max(1.0, np.abs(asked).max(initial=0)) >= _EXACT:
                    impacts, asked = impacts.astype(np.int64), asked.astype(np.int64)
            shard = Postings(ids[r], impacts)
            for i, one in zip(q_ids[s].tolist(), asked, strict=True):
                found, score, _ = shard.search(one, i, k)
                score = [int(z) for z in score.tolist()]
                fits = [min(max(z, -(1 << 63)), (1 << 63) - 1) for z in score]
                out.append(pa.RecordBatch.from_arrays([pa.array([i] * len(found), pa.int64()), pa.array(found, pa.int64()), pa.array(fits, pa.int64()), pa.array([_beyond(z) for z in score], pa.binary())], schema=schema))
        return pa.Table.from_batches(out, schema=schema).combine_chunks()

    return run


def top_k(table: DataFrame, is_query: Column, k: int = 20, scale: int = 64, shard_rows: int | None = None, shard_bytes: int = 64 << 20, block_rows: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score for the rows (of the same table) that is_query picks."""
    rows = V.clean(table)
    dealt, n, most = V.sharded(rows, shard_rows, shard_bytes)
    asked, n_blocks = V.to_all_shards(V.asked(rows, is_query), n, block_rows or most)
    left = dealt.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(n_blocks - 1))))
    keys = ["shard", "block"]
    return V.merged(left.groupBy(*keys).cogroup(asked.groupBy(*keys)).applyInArrow(_search(k, scale), V.HITS.format("long") + ", beyond binary"), k, F.coalesce("beyond", F.lit(_LONG)).desc())
