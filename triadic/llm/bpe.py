"""Byte-level BPE encoding and decoding by a rank file, with a two-tier lookup.

A piece (one match of the pattern) that is a whole vocabulary entry is resolved by a minimal perfect hash of the
vocabulary with the entry's bytes compared; any other piece is merged: its bytes form a linked list, a heap holds the
adjacent pairs that have a rank, and the lowest (rank, position) merges first, in O(n log n) for a piece of n bytes,
however long. Ids of units already seen stay in a bounded cache (see ``units``).

Defined cases: a null or empty text has no ids and decodes to empty bytes; null and repeated doc_ids are
rows of their own; extra columns are ignored. Decoding yields bytes: any run of ids has one, valid UTF-8 or not.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as T
from .perfect_hash import PerfectHash
from .staging import carried, named
from .units import UnitEncoder

CACHED_UNITS = 700_000
CACHED_PIECES = 300_000  # merged ones: units that differ by punctuation share them


_SIDE = 20  # bits of an id in a pair
_PLACE = 40  # bits of a place in a heap entry
_AT = (1 << _PLACE) - 1


def _hashes(pieces: list[bytes]) -> np.ndarray:
    ends = np.cumsum([len(p) for p in pieces], dtype=np.int64)
    data = np.frombuffer(b"".join(pieces), np.uint8)
    return T.hash_ranges(data, np.append(0, ends)[:-1], ends, False, T.BASES[0])


class Codec:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.pattern = ranks, regex.compile(pattern)
        entries = list(ranks.items())
        keys = _hashes([b for b, _ in entries])
        self.hash = PerfectHash.build(keys)
        self.slots: list[tuple[bytes, int]] = [(b"", -1)] * len(entries)
        for e, slot in zip(entries, self.hash.find_many(keys).tolist(), strict=True):
            self.slots[slot] = e
        self.bytes_of = [b""] * (1 + max(ranks.values(), default=-1))
        for b, i in entries:
            self.bytes_of[i] = b
        self.width = np.array([len(b) for b in self.bytes_of])
        self.single = [ranks.get(bytes([b])) for b in range(256)]
        self.first = [-1] * (1 << 16)  # what two bytes merge to
        for b, i in entries:
            if len(b) == 2:
                self.first[b[0] << 8 | b[1]] = i
        # what two symbols merge to: every split of an entry into two entries
        self.pairs = {left << _SIDE | right: i for b, i in entries for k in range(1, len(b)) if (left := ranks.get(b[:k])) is not None and (right := ranks.get(b[k:])) is not None}
        self.seen: dict[bytes, list[int]] = {}
        self.encode = UnitEncoder(self._joined, self._alone, most=CACHED_UNITS).encode

    def whole(self, pieces: list[bytes]) -> list[int]:
        """The first tier: the id of each piece that is an entry, else -1."""
        out = []
        for p, s in zip(pieces, self.hash.find_many(_hashes(pieces)).tolist(), strict=True):
            found, i = self.slots[s]
            out.append(i if found == p else -1)
        return out

    def merged(self, piece: bytes) -> list[int]:
        """The second tier: the pair of least rank merges first, the leftmost among equals. rank[i] is that of the symbol
        at i with the next one, -1 for none; a heap entry whose rank is no longer there has been overtaken."""
        n, pair, first, single = len(piece), self.pairs.get, self.first, self.single
        symbol = [single[b] for b in piece]
        rank = [first[a << 8 | b] for a, b in zip(piece, piece[1:], strict=False)]
        heap = [r << _PLACE | i for i, r in enumerate(rank) if r >= 0]
        heapify(heap)
        rank.append(-1)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        while heap:
            top = heappop(heap)
            i = top & _AT
            r = top >> _PLACE
            if rank[i] != r:
                continue
            j = after[i]
            symbol[i] = r
            symbol[j] = rank[j] = -1
            k = after[i] = after[j]
            q = -1
            if k < n:
                before[k] = i
                q = pair(r << _SIDE | symbol[k], -1)
                if q >= 0:
                    heappush(heap, q << _PLACE | i)
            rank[i] = q
            h = before[i]
            if h >= 0:
                q = rank[h] = pair(symbol[h] << _SIDE | r, -1)
                if q >= 0:
                    heappush(heap, q << _PLACE | h)
        return [x for x in symbol if x >= 0]

    def _ids(self, pieces: list[str]) -> np.ndarray:
        raw = [p.encode("utf-8", "surrogatepass") for p in pieces]
        out: list[int] = []
        if len(self.seen) > CACHED_PIECES:
            self.seen = {}
        seen = self.seen
        for p, i in zip(raw, self.whole(raw), strict=True):
            if i >= 0:
                out.append(i)
                continue
            ids = seen.get(p)
            if ids is None:
                ids = self.merged(p)
                if len(p) <= 64:
                    seen[p] = ids
            out += ids
        return np.array(out, np.int64)

    def _joined(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = self._ids([p for x in texts for p in self.pattern.findall(x)])
        return ids, self.width[ids]

    def _alone(self, text: str) -> np.ndarray:
        return self._ids(self.pattern.findall(text)).astype(np.uint32)

    def decode(self, ids: list[int]) -> bytes:
        return b"".join([self.bytes_of[i] for i in ids])


@lru_cache(maxsize=2)
def entries(path: str) -> list[bytes]:
    """The bytes of each id: all that decoding needs."""
    with open(path, "rb") as f:
        found = {int(rank): base64.b64decode(token) for token, rank in (line.split() for line in f if line.strip())}
    return [found.get(i, b"") for i in range(1 + max(found, default=-1))]


@lru_cache(maxsize=2)
def load(path: str, pattern: str) -> Codec:
    return Codec({b: i for i, b in enumerate(entries(path)) if b}, pattern)


def public(name: str = "byte_bpe_multi_50k.tiktoken") -> tuple[str, str]:
    """Path and pattern of a public rank file; every executor has these files."""
    from triadic import _tokenizer_assets

    return _tokenizer_assets.path(name), _tokenizer_assets.PATTERN


def encode(docs: DataFrame, path: str | None = None, pattern: str | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, ids (array of int) and the columns to carry, one row for each row of docs."""
    if path is None or pattern is None:
        path, pattern = public()
    more, ddl, fields = carried(docs, carry)
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32())), *fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = load(path, pattern)
        for part in T.slices(batches, "text", 2 << 20):
            ids, offsets = codec.encode(part.column("text"))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids.astype(np.int32))), *(part.column(c).cast(t) for c, t in fields)], schema=schema)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *more)
    return named(rows.mapInArrow(run, "doc_id long, ids array<int>" + ddl), carry)


def decode(encoded: DataFrame, path: str | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, ids, decoded (binary) and the columns to carry, one row for each row of encoded; null ids decode to null."""
    if path is None:
        path = public()[0]
    more, ddl, fields = carried(encoded, carry)
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32())), ("decoded", pa.binary()), *fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = entries(path)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                out = [b"".join([table[i] for i in x.values.to_pylist()]) if x.is_valid else None for x in part.column("ids")]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("ids").cast(pa.list_(pa.int32())), pa.array(out, pa.binary()), *(part.column(c).cast(t) for c, t in fields)], schema=schema)

    return named(encoded.select("doc_id", "ids", *more).mapInArrow(run, "doc_id long, ids array<int>, decoded binary" + ddl), carry)


def round_trip(docs: DataFrame, path: str | None = None, pattern: str | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, ids, decoded (binary, from the ids alone) and the columns to carry: encode and decode in one pass, so that
    a task has one worker and the ids cross to it once."""
    if path is None or pattern is None:
        path, pattern = public()
    more, ddl, fields = carried(docs, carry)
    schema = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32())), ("decoded", pa.binary()), *fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = load(path, pattern)
        for part in T.slices(batches, "text", 2 << 20):
            ids, offsets = codec.encode(part.column("text"))
            at = offsets.tolist()
            decoded = pa.array([codec.decode(ids[a:b].tolist()) for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())
            lists = pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), lists, decoded, *(part.column(c).cast(t) for c, t in fields)], schema=schema)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *more)
    return named(rows.mapInArrow(run, "doc_id long, ids array<int>, decoded binary" + ddl), carry)
