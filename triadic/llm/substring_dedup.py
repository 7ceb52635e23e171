"""Removal of repeated word windows, found through difference-cover anchors.

A difference cover D modulo v holds, for any two positions p and q, a shift d < v with p + d and q + d both in D
modulo v. So when two windows of ``window`` words are equal, the anchors (runs of ``window - v + 1`` words) at that
shift are equal too and both start at cover positions: hashing only |D| of every v positions finds every match.

Plan (no pairs are formed, and no key's rows meet in one task unreduced):

1. *Anchors.* Each run of documents hashes its anchors. A hash that occurs twice within the run is known to be
   shared; only one entry per run and hash travels on, packed with the others of its bucket into one row. So a hot
   anchor sends one entry per run, whatever its share of the rows. Buckets report entries that meet another run's.
2. *Extension.* Documents with shared anchors extend them to the windows that hold them at a shift below v, and hash
   these windows in full, from two independent hashes of their words (96 bits of both together). The same exchange finds each window's first occurrence; all others are marked.
3. *Cut.* Marked windows cover words; what is left is joined by single spaces.

The texts are shuffled once (both joins on doc_id read the same exchange).

Defined cases: a null text has no words and its kept text is empty; a document with fewer words than a window is left
alone. Rows with a null doc_id have no place in the order: they neither remove words nor lose any. Rows that share a
doc_id count as one position in the order: what a smaller doc_id or an earlier start repeats is removed from each of
them, but equal starts under the same doc_id don't remove each other. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as T
from .staging import buckets, carried, named

# Perfect difference sets; every residue is a difference of two members.
COVERS = {3: (0, 1), 7: (0, 1, 3), 13: (0, 1, 3, 9), 21: (0, 1, 4, 14, 16)}

KEY_BYTES = 6
HELD = 1_000_000  # anchors
_ENTRIES = "kind int, bucket int, doc_ids binary, keys binary, starts binary"
_BACK_DDL = "home int, doc_ids binary, counts binary, values binary"
_SECOND_SEED = 0x165667B19E3779F9


def _by_bucket(bucket: np.ndarray) -> Iterator[tuple[int, slice]]:
    edges = T.runs(bucket)
    for a, b in zip(edges[:-1], edges[1:], strict=True):
        yield int(bucket[a]), slice(int(a), int(b))


def _rows(schema: pa.Schema, rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(schema)], schema=schema)


_OUT = pa.schema([("kind", pa.int32()), ("bucket", pa.int32()), ("doc_ids", pa.binary()), ("keys", pa.binary()), ("starts", pa.binary())])
_MARKS = pa.schema([("doc_id", pa.int64()), ("marks", pa.binary())])
_BACK = pa.schema([("home", pa.int32()), ("doc_ids", pa.binary()), ("counts", pa.binary()), ("values", pa.binary())])


def _home(doc: np.ndarray, n_buckets: int) -> np.ndarray:
    return (T.mix(doc.astype(np.int64).view(np.uint64)) % np.uint64(n_buckets)).astype(np.int64)


def _pack_back(doc: np.ndarray, value: np.ndarray, n_buckets: int) -> Iterator[tuple[int, bytes, bytes, bytes]]:
    """(doc, value) pairs for the way back: one row for each class of documents, whatever their number."""
    home = _home(doc, n_buckets)
    order = np.lexsort((value, doc, home))
    doc, value, home = doc[order], value[order], home[order]
    for h, s in _by_bucket(home):
        edges = T.runs(doc[s])
        yield h, T.pack_ints(doc[s][edges[:-1]]), T.pack_ints(np.diff(edges)), T.pack_ints(value[s])


def _unpack_home(table: pa.Table) -> pa.Table:
    """All of a class's pairs: one row for each document, its distinct values packed."""
    docs, values = [], []
    for d, c, v in zip(*(table.column(x).to_pylist() for x in ("doc_ids", "counts", "values")), strict=True):
        docs.append(np.repeat(T.unpack_ints(d), T.unpack_ints(c)))
        values.append(T.unpack_ints(v))
    doc, value = np.concatenate(docs), np.concatenate(values)
    order = np.lexsort((value, doc))
    doc, value = doc[order], value[order]
    edges = T.runs(doc, value)[:-1]
    doc, value = doc[edges], value[edges]
    edges = T.runs(doc)
    return pa.Table.from_arrays([pa.array(doc[edges[:-1]]), pa.array([T.pack_ints(value[a:b]) for a, b in zip(edges[:-1], edges[1:], strict=True)], pa.binary())], schema=_MARKS)


def _cover_positions(pos: np.ndarray, room: np.ndarray, period: int, length: int, window: int, counts: np.ndarray) -> np.ndarray:
    lookup = np.zeros(period, bool)
    lookup[list(COVERS[period])] = True
    return lookup[pos % period] & (room >= length) & (counts >= window)


def _anchor_keys(w: T.Words, period: int, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Indexes of words at which an anchor starts, and the anchors' hashes."""
    length = window - period + 1
    n, counts, pos = len(w.starts), np.repeat(w.counts, w.counts), w.position()
    at = np.flatnonzero(_cover_positions(pos, counts - pos, period, length, window, counts)[: max(0, n - length + 1)])
    return at, T.grams(w.hash, length)[at]


def _anchors(n_buckets: int, period: int, window: int):
    shift = np.uint64(64 - (n_buckets.bit_length() - 1)) if n_buckets > 1 else None

    def packed(doc: np.ndarray, key: np.ndarray) -> pa.RecordBatch:
        order = np.argsort(key, kind="stable")
        doc, key = doc[order], key[order]
        edges = T.runs(key)
        size = np.diff(edges)
        lead = edges[:-1]
        # a run among these is shared; its entry only tells others, hence no document
        rows: list[tuple] = []
        twice = np.repeat(size > 1, size)
        for h, *back in _pack_back(doc[twice], _low(key[twice]).view(np.int64), n_buckets):
            rows.append((1, h, *back))
        k, d, once = key[lead], doc[lead], size == 1
        bucket = (k >> shift).astype(np.int64) if shift is not None else np.zeros(len(k), np.int64)
        for b, s in _by_bucket(bucket):
            one, many = once[s], ~once[s]
            # single entries first, with their documents; then the shared ones without
            kk, dd = k[s], d[s][one]
            by = np.argsort(dd, kind="stable")
            rows.append((0, b, T.pack_ints(dd[by]), T.pack_keys(np.concatenate([kk[one][by], kk[many]]), KEY_BYTES), None))
        return _rows(_OUT, rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        docs: list[np.ndarray] = []
        keys: list[np.ndarray] = []
        for part in T.slices(batches, "text"):
            ids = part.column("doc_id")
            w = T.words(part.column("text"))
            at, key = _anchor_keys(w, period, window)
            doc = np.repeat(ids.fill_null(0).to_numpy(zero_copy_only=False), w.counts)[at]
            if ids.null_count:
                live = np.repeat(ids.is_valid().to_numpy(zero_copy_only=False), w.counts)[at]
                doc, key = doc[live], key[live]
            docs.append(doc)
            keys.append(key)
            if sum(map(len, keys)) >= HELD:  # several slices share their rows: more entries to a row, fewer for hot anchors
                yield packed(np.concatenate(docs), np.concatenate(keys))
                docs, keys = [], []
        if sum(map(len, keys)):
            yield packed(np.concatenate(docs), np.concatenate(keys))

    return run


def _meet_anchors(n_buckets: int):
    """One bucket: entries whose key another slice has as well go back to their documents as marks."""

    def run(table: pa.Table) -> pa.Table:
        rows: list[tuple] = []
        docs, keys = [], []
        for kind, bucket, d, k, v in zip(*(table.column(c).to_pylist() for c in ("kind", "bucket", "doc_ids", "keys", "starts")), strict=True):
            if kind == 1:
                rows.append((bucket, d, k, v))
                continue
            kk, dd = T.unpack_keys(k, KEY_BYTES), T.unpack_ints(d)
            keys.append(kk)
            docs.append(np.concatenate([dd, np.full(len(kk) - len(dd), np.iinfo(np.int64).min)]))
        if keys:
            key, doc = np.concatenate(keys), np.concatenate(docs)
            order = np.argsort(key, kind="stable")
            key, doc = key[order], doc[order]
            size = np.diff(T.runs(key))
            hit = np.repeat(size > 1, size) & (doc != np.iinfo(np.int64).min)
            rows += _pack_back(doc[hit], key[hit].view(np.int64), n_buckets)
        return pa.Table.from_batches([_rows(_BACK, rows)])

    return run


def _low(key: np.ndarray) -> np.ndarray:
    return key & np.uint64((1 << (8 * KEY_BYTES)) - 1)


def _extend(n_buckets: int, period: int, window: int):
    shift = np.uint64(64 - (n_buckets.bit_length() - 1)) if n_buckets > 1 else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices((b.filter(b.column("marks").is_valid()) for b in batches), "text"):
            ids = part.column("doc_id").to_numpy(zero_copy_only=False)
            w = T.words(part.column("text"))
            at, key = _anchor_keys(w, period, window)
            known = np.unique(np.concatenate([T.unpack_ints(x) for x in part.column("marks").to_pylist()]).view(np.uint64))
            if not len(known) or not len(at):
                continue
            low = _low(key)
            there = np.minimum(np.searchsorted(known, low), len(known) - 1)
            at = at[known[there] == low]
            n, pos = len(w.starts), w.position()
            counts = np.repeat(w.counts, w.counts)
            diff = np.zeros(n + 1, np.int64)
            np.add.at(diff, np.maximum(at - (period - 1), at - pos[at]), 1)
            np.add.at(diff, at + 1, -1)
            wanted = np.flatnonzero((np.cumsum(diff[:-1]) > 0) & (counts - pos >= window))
            if not len(wanted):
                continue
            h1, h2 = T.grams(w.hash, window)[wanted], T.grams(w.second(), window, _SECOND_SEED)[wanted]
            doc, start = ids[w.row_of()[wanted]], pos[wanted]
            order = np.lexsort((start, doc, h2, h1))
            h1, h2, doc, start = h1[order], h2[order], doc[order], start[order]
            edges = T.runs(h1, h2)
            lead = np.repeat(edges[:-1], np.diff(edges))
            later = (doc != doc[lead]) | (start != start[lead])
            rows = [(1, *back) for back in _pack_back(doc[later], start[later], n_buckets)]
            lead = edges[:-1]
            h1, h2, doc, start = h1[lead], h2[lead], doc[lead], start[lead]
            bucket = (h1 >> shift).astype(np.int64) if shift is not None else np.zeros(len(h1), np.int64)
            for b, s in _by_bucket(bucket):
                by = np.argsort(doc[s], kind="stable")
                rows.append((0, b, T.pack_ints(doc[s][by]), T.pack_keys(h1[s][by], 8) + T.pack_keys(h2[s][by], 4), T.pack_ints(start[s][by])))
            yield _rows(_OUT, rows)

    return run


def _meet_windows(n_buckets: int):
    """One bucket: of each window the first (doc_id, start) stays; the others become marks."""

    def run(table: pa.Table) -> pa.Table:
        rows: list[tuple] = []
        docs, starts, k1, k2 = [], [], [], []
        for kind, bucket, d, k, s in zip(*(table.column(c).to_pylist() for c in ("kind", "bucket", "doc_ids", "keys", "starts")), strict=True):
            if kind == 1:
                rows.append((bucket, d, k, s))
                continue
            docs.append(T.unpack_ints(d))
            starts.append(T.unpack_ints(s))
            k1.append(T.unpack_keys(k[: 8 * len(docs[-1])], 8))
            k2.append(T.unpack_keys(k[8 * len(docs[-1]) :], 4))
        if docs:
            doc, start, h1, h2 = map(np.concatenate, (docs, starts, k1, k2))
            order = np.lexsort((start, doc, h2, h1))
            doc, start, h1, h2 = doc[order], start[order], h1[order], h2[order]
            edges = T.runs(h1, h2)
            lead = np.repeat(edges[:-1], np.diff(edges))
            later = (doc != doc[lead]) | (start != start[lead])
            rows += _pack_back(doc[later], start[later], n_buckets)
        return pa.Table.from_batches([_rows(_BACK, rows)])

    return run


def _cut(window: int, schema: pa.Schema, more: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "text", 1 << 20):
            texts, marks = part.column("text"), part.column("marks").to_pylist()
            n_words, n_removed, kept = [], [], []
            for i, text in enumerate(texts):
                found = (text.as_py() or "").encode("utf-8", "surrogatepass").split()
                gone = 0
                if marks[i]:
                    starts = T.unpack_ints(marks[i])
                    diff = np.zeros(len(found) + 1, np.int64)
                    np.add.at(diff, starts, 1)
                    np.add.at(diff, starts + window, -1)
                    stays = np.cumsum(diff[:-1]) == 0
                    gone = int(len(found) - stays.sum())
                    left = [x for x, y in zip(found, stays.tolist(), strict=True) if y]
                else:
                    left = found
                n_words.append(len(found))
                n_removed.append(gone)
                kept.append(b" ".join(left))
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id"), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string()), *(part.column(c) for c in more)], schema=schema)

    return run


def repeated_windows(docs: DataFrame, window: int = 20, period: int = 13, bucket_bytes: int = 2 << 20, more: tuple = ()) -> tuple[DataFrame, DataFrame]:
    """(texts, marks): the documents' doc_id and text (and more columns) dealt by doc_id, and for each document with repeats the packed
    starts of its windows whose words also start earlier."""
    if period not in COVERS or window < period:
        raise ValueError(f"period must be one of {sorted(COVERS)} and at most the window")
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *more)
    texts, n = buckets(texts, bucket_bytes)
    shared = texts.select("doc_id", "text").mapInArrow(_anchors(n, period, window), _ENTRIES).groupBy("bucket").applyInArrow(_meet_anchors(n), _BACK_DDL)
    shared = shared.groupBy("home").applyInArrow(_unpack_home, "doc_id long, marks binary")
    # a left join, as the last one: equal plans share the shuffled texts
    found = texts.join(shared.hint("merge"), "doc_id", "left").mapInArrow(_extend(n, period, window), _ENTRIES)
    marks = found.groupBy("bucket").applyInArrow(_meet_windows(n), _BACK_DDL)
    marks = marks.groupBy("home").applyInArrow(_unpack_home, "doc_id long, marks binary")
    return texts, marks


def remove_repeats(docs: DataFrame, window: int = 20, period: int = 13, bucket_bytes: int = 2 << 20, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, n_removed, kept (the words left, joined by single spaces) and the columns to carry, one row per
    row of docs."""
    more, ddl, fields = carried(docs, carry)
    texts, marks = repeated_windows(docs, window, period, bucket_bytes, tuple(more))
    schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept", pa.string()), *fields])
    cut = _cut(window, schema, [f for f, _ in fields])
    return named(texts.join(marks.hint("merge"), "doc_id", "left").mapInArrow(cut, "doc_id long, n_words long, n_removed long, kept string" + ddl), carry)


def brute_force(rows: list[tuple[int | None, str | None]], window: int = 20) -> dict[int, tuple[int, int, str]]:
    """The definition, on small inputs with distinct ids: {doc_id: (n_words, n_removed, kept)}."""
    texts = {d: (t or "").encode().split() for d, t in rows}
    seen: set[tuple] = set()
    out = {}
    for d in sorted(texts):
        ws = texts[d]
        gone = [False] * len(ws)
        for i in range(len(ws) - window + 1):
            k = tuple(ws[i : i + window])
            if k in seen:
                gone[i : i + window] = [True] * window
            seen.add(k)
        out[d] = (len(ws), sum(gone), b" ".join(x for x, g in zip(ws, gone, strict=True) if not g).decode())
    return out
