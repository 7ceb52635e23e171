"""Words and their hashes, computed over the buffers of Arrow string columns.

A word is a maximal run of bytes outside 0x20 and 0x09-0x0D; as those bytes never occur inside a
multi-byte UTF-8 character this equals the pattern ``[^\\x20\\x09-\\x0D]+`` on characters.
Everything is vectorised over a slice of rows of bounded size, so that memory follows the slice (or one
very long text), not the partition.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE_BYTES = 4 << 20
LONG = 256  # bytes; longer ranges go to a library hash
BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)  # seeds of the two independent hashes
MASK = (1 << 64) - 1

_SEP = np.zeros(256, bool)
_SEP[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)  # masks of the first k of eight bytes


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit words (the constants are those of the public splitmix64 generator)."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (int64, one more than the rows) and bytes of a string column; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, off, data = column.buffers()
    n = len(column)
    if n == 0 or off is None:
        return np.zeros(n + 1, np.int64), np.zeros(0, np.uint8)
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    raw = raw[offsets[0] : offsets[-1]]
    return offsets - offsets[0], raw


def release() -> None:
    """Give freed memory back: a worker that waits for its next task holds little."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut batches into runs of rows that hold at most ``limit`` bytes of text, or one row."""
    for batch in batches:
        if not batch.num_rows:
            continue
        off, _ = buffers(batch.column(batch.schema.get_field_index(column)))
        at = 0
        while at < batch.num_rows:
            upto = max(at + 1, int(np.searchsorted(off, off[at] + limit, "right")) - 1)
            yield batch.slice(at, upto - at)
            at = upto
    release()


@dataclass
class Words:
    offsets: np.ndarray  # of rows, in bytes
    data: np.ndarray
    starts: np.ndarray  # of words, in bytes
    ends: np.ndarray
    first: np.ndarray  # index of each row's first word, and the end
    hash: np.ndarray | None
    lower: bool = False

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.counts)), self.counts)

    def position(self) -> np.ndarray:
        return np.arange(len(self.starts)) - np.repeat(self.first[:-1], self.counts)

    def second(self) -> np.ndarray:
        """Hashes of the words that are independent of the first ones."""
        return hash_ranges(self.data, self.starts, self.ends, self.lower, BASES[1])


def eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number, zeros beyond the end."""
    raw = np.append(data, np.zeros(8, np.uint8))
    return np.ndarray((len(data) + 1,), "<u8", raw, strides=(1,))


def hash_ranges(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool, seed: int) -> np.ndarray:
    """64-bit hashes of byte ranges: eight bytes at a time enter a state that a bijective finaliser mixes in between, so
    that ranges of eight bytes at most never collide with others of their length, and no structure of longer ones cancels out
    (as it would in a polynomial modulo 2**64). Ranges over LONG bytes go through BLAKE2."""
    if lower:
        data = _LOWER[data]
    eight, size = eights(data), ends - starts
    out = mix(size.astype(np.uint64) + np.uint64(seed))
    for i in np.flatnonzero(size > LONG):
        out[i] = int.from_bytes(hashlib.blake2b(data[starts[i] : ends[i]].tobytes(), digest_size=8, key=seed.to_bytes(8, "little")).digest(), "little")
    todo = np.flatnonzero(size <= LONG)
    at, left, state = starts[todo], size[todo], out[todo]
    while len(todo):
        state = mix(state ^ (eight[at] & _FIRST[np.minimum(left, 8)]))
        on = left > 8
        out[todo[~on]] = state[~on]
        todo, at, left, state = todo[on], at[on] + 8, left[on] - 8, state[on]
    return out


#: Separators for runs of letters and digits: every other ASCII byte.
NOT_ALNUM = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])


def same_ranges(a: np.ndarray, a_starts: np.ndarray, b: np.ndarray, b_starts: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Whether the ranges of equal size hold the same bytes; a and b are what ``eights`` gives."""
    out = np.ones(len(size), bool)
    todo, at, left = np.arange(len(size)), np.zeros(len(size), np.int64), size
    while len(todo):
        ok = ((a[a_starts[todo] + at] ^ b[b_starts[todo] + at]) & _FIRST[np.minimum(left, 8)]) == 0
        out[todo[~ok]] = False
        on = ok & (left > 8)
        todo, at, left = todo[on], at[on] + 8, left[on] - 8
    return out


def words(column: pa.Array, lower: bool = False, hashed: bool = True, separators: np.ndarray = _SEP) -> Words:
    offsets, data = buffers(column)
    n = len(data)
    if n == 0:
        e = np.zeros(0, np.int64)
        return Words(offsets, data, e, e, np.zeros(len(offsets), np.int64), np.zeros(0, np.uint64) if hashed else None, lower)
    inside = ~separators[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    begin = inside.copy()
    begin[1:] &= ~inside[:-1] | edge[1:n]
    stop = inside.copy()
    stop[:-1] &= ~inside[1:] | edge[1:n]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(stop) + 1
    first = np.searchsorted(starts, offsets)
    return Words(offsets, data, starts, ends, first, hash_ranges(data, starts, ends, lower, BASES[0]) if hashed else None, lower)


def joined(a: np.ndarray, b: np.ndarray, seed: int = BASES[1]) -> np.ndarray:
    """Hashes of sequences from those of their two parts, in order."""
    return mix(a * np.uint64(seed | 1) + b)


def grams(h: np.ndarray, n: int, seed: int = BASES[1]) -> np.ndarray:
    """Hashes of all runs of n word hashes, at the run's first word, put together from runs of 1, 2, 4, ... words; the
    caller masks runs that cross rows."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    out, at, run, length = None, 0, h, 1
    while True:
        if n & length:
            part = run[at : at + m]
            out = part if out is None else joined(out, part, seed)
            at += length
        if 2 * length > n:
            return out
        run = joined(run[:-length], run[length:], seed)
        length *= 2


def pack_ints(a: np.ndarray) -> bytes:
    """Integers in the narrowest unsigned type; after an offset (upper-case kind) where that makes them narrower or none negative."""
    if not len(a):
        return b""
    base, top = int(a.min()), int(a.max())
    narrow = lambda n: next(k for k in "BHIQ" if n < 1 << (8 * np.dtype(k).itemsize))
    kind = narrow(top - base)
    if base >= 0 and narrow(top) == kind:
        return kind.lower().encode() + a.astype(kind).tobytes()
    return kind.encode() + base.to_bytes(8, "little", signed=True) + (a - base).astype(kind).tobytes()


def unpack_ints(b: bytes) -> np.ndarray:
    if not b:
        return np.zeros(0, np.int64)
    kind = chr(b[0])
    if kind.islower():
        return np.frombuffer(b, kind.upper(), offset=1).astype(np.int64)
    return np.frombuffer(b, kind, offset=9).astype(np.int64) + int.from_bytes(b[1:9], "little", signed=True)


def varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def read_varint(data: bytes, at: int) -> tuple[int, int]:
    """The number at a place, and the place after it."""
    n = shift = 0
    while data[at] > 127:
        n |= (data[at] & 127) << shift
        shift, at = shift + 7, at + 1
    return n | data[at] << shift, at + 1


def pack_keys(k: np.ndarray, width: int) -> bytes:
    """The low ``width`` bytes of each 64-bit key."""
    return np.ascontiguousarray(k.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, :width].tobytes()


def unpack_keys(b: bytes, width: int) -> np.ndarray:
    raw = np.frombuffer(b, np.uint8).reshape(-1, width)
    out = np.zeros((len(raw), 8), np.uint8)
    out[:, :width] = raw
    return out.view("<u8").ravel()


def runs(*sorted_keys: np.ndarray) -> np.ndarray:
    """Starts of the runs of equal keys, and the length at the end."""
    n = len(sorted_keys[0])
    if not n:
        return np.zeros(1, np.int64)
    new = np.zeros(n, bool)
    new[0] = True
    for k in sorted_keys:
        new[1:] |= k[1:] != k[:-1]
    return np.append(np.flatnonzero(new), n)
