"""Cutting texts where a byte-level BPE pattern always cuts, so that equal units are encoded once.

The public pattern never joins a space to what is before it, except inside a run of white space. So a text in which no
single space stands between two white-space characters (or between one and the end) can be cut before every space, and
encoding the units one by one equals encoding the text. Other texts, and texts with white space beyond ASCII, control
separators or an added token's string, are encoded whole.

Units are found and hashed over the Arrow buffer; each distinct unit of a slice is looked up in a bounded cache of packed
ids, and only new units reach the encoder, many joined into one long text and told apart again by the bytes their ids stand
for. A hash only proposes: the bytes of every unit are compared with those of the unit whose ids it gets. Units of more than
``LONGEST`` bytes are encoded one by one and not kept.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa

from . import textkit as T

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E), *range(0x1C, 0x20)]] = True
_LEADS = np.zeros(256, bool)
_LEADS[[0xC2, 0xE1, 0xE2, 0xE3, *range(0x1C, 0x20)]] = True
# White space beyond ASCII, in UTF-8
_WIDE = [c.encode() for c in "\x85\xa0                　"] + [bytes([b]) for b in range(0x1C, 0x20)]


LONGEST = 256


def ragged(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The positions begin[i], begin[i] + 1, ... of each i in turn."""
    ends = np.cumsum(size)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(begin - (ends - size), size)


def _whole_rows(offsets: np.ndarray, data: np.ndarray, special: list[bytes]) -> np.ndarray:
    """Rows that can't be cut before every space."""
    n, size = len(data), np.diff(offsets)
    space = _SPACE[data]
    after = np.ones(n + 1, bool)  # the next byte is white space or another row's
    after[:n] = space
    after[offsets] = True
    before = np.zeros(n, bool)
    before[1:] = space[:-1]
    before[offsets[:-1][size > 0]] = False
    bad = np.flatnonzero((data == 0x20) & before & after[1:])
    where, raw = [bad], data.tobytes()
    for w in special + (_WIDE if _LEADS[data].any() else []):
        at = raw.find(w)
        while at >= 0:  # once for each row
            where.append(np.array([at]))
            at = raw.find(w, int(offsets[np.searchsorted(offsets, at, "right")]))
    out = np.zeros(len(size), bool)
    out[np.searchsorted(offsets, np.concatenate(where), "right") - 1] = True
    return out & (size > 0)


class KeyTable:
    """64-bit keys to row numbers by open addressing, in arrays: 12 bytes a slot, no objects."""

    def __init__(self, slots: int):
        self.mask = slots - 1
        self.keys, self.rows = np.zeros(slots, np.uint64), np.full(slots, -1, np.int32)

    def find(self, keys: np.ndarray) -> np.ndarray:
        out = np.full(len(keys), -1, np.int64)
        todo, at = np.arange(len(keys)), (keys & np.uint64(self.mask)).astype(np.int64)
        while len(todo):
            rows = self.rows[at]
            hit = (rows >= 0) & (self.keys[at] == keys[todo])
            out[todo[hit]] = rows[hit]
            on = (rows >= 0) & ~hit
            todo, at = todo[on], (at[on] + 1) & self.mask
        return out

    def add(self, keys: np.ndarray, rows: np.ndarray) -> None:
        """Distinct keys; one that is there already gets the new row."""
        at = (keys & np.uint64(self.mask)).astype(np.int64)
        todo = np.arange(len(keys))
        while len(todo):
            free = (self.rows[at] < 0) | (self.keys[at] == keys[todo])
            self.rows[at[free]], self.keys[at[free]] = rows[todo[free]], keys[todo[free]]
            lost = self.rows[at] != rows[todo]
            todo, at = todo[lost], (at[lost] + 1) & self.mask


class UnitEncoder:
    """``joined`` encodes long texts and gives all their ids and the bytes that each stands for; ``alone`` encodes one text.
    The cache holds about ``most`` units; when it is full, those that more than one slice held stay."""

    def __init__(self, joined: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], alone: Callable[[str], np.ndarray], special: list[str] | None = None, most: int = 1_000_000):
        self.joined, self.alone, self.most = joined, alone, most
        self.special = [s.encode() for s in special or []]
        self.table = KeyTable(1 << (2 * most).bit_length())
        self.keys, self.n_cached = np.zeros(1024, np.uint64), 0
        self.begin, self.size, self.hits = np.zeros(1024, np.int32), np.zeros(1024, np.int32), np.zeros(1024, np.int32)
        self.values, self.used = np.zeros(4096, np.uint32), 0
        self.text_begin, self.text_size = np.zeros(1024, np.int32), np.zeros(1024, np.int32)
        self.text, self.text_used = np.zeros(4096, np.uint8), 0  # the units' bytes, with eight to spare

    def _turn(self) -> None:
        """Keep the units of more than one slice; if those are most, none."""
        keep = np.flatnonzero(self.hits[: self.n_cached] > 1)
        if len(keep) > self.most // 2:
            keep = keep[:0]
        size = self.size[keep]
        values = self.values[ragged(self.begin[keep].astype(np.int64), size)]
        text_size = self.text_size[keep]
        text = self.text[ragged(self.text_begin[keep].astype(np.int64), text_size)]
        n = len(keep)
        self.keys[:n], self.size[:n], self.hits[:n], self.text_size[:n] = self.keys[keep], size, 0, text_size
        self.begin[:n], self.text_begin[:n] = np.cumsum(size) - size, np.cumsum(text_size) - text_size
        self.values[: len(values)], self.text[: len(text)] = values, text
        self.used, self.text_used, self.n_cached = len(values), len(text), n
        self.table = KeyTable(self.table.mask + 1)
        self.table.add(self.keys[:n], np.arange(n))

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows, offsets of the rows); a null has none."""
        offsets, data = T.buffers(column)
        n_rows = len(offsets) - 1
        if not len(data):
            return np.zeros(0, np.uint32), np.zeros(n_rows + 1, np.int64)
        if self.n_cached > self.most:
            self._turn()
        whole = _whole_rows(offsets, data, self.special)
        cut = data == 0x20
        filled = np.diff(offsets) > 0
        for r in np.flatnonzero(whole):
            cut[offsets[r] : offsets[r + 1]] = False
        cut[offsets[:-1][filled]] = True
        starts = np.flatnonzero(cut)
        ends = np.append(starts[1:], len(data))
        row = np.searchsorted(offsets, starts, "right") - 1
        alone = whole[row] | (ends - starts > LONGEST)
        size = np.zeros(len(starts), np.int64)
        begin = np.zeros(len(starts), np.int64)
        plain = np.flatnonzero(~alone)
        if len(plain):
            at, odd = self._rows_of(data, starts[plain], ends[plain])
            begin[plain], size[plain] = self.begin[at], self.size[at]
            alone[plain[odd]] = True
        extra, values = self.used, [self.values[: self.used]]
        for u in np.flatnonzero(alone):
            ids = self.alone(data[starts[u] : ends[u]].tobytes().decode("utf-8", "replace"))
            begin[u], size[u] = extra, len(ids)
            values.append(ids.astype(np.uint32))
            extra += len(ids)
        pool = np.concatenate(values) if len(values) > 1 else values[0]
        out = pool[ragged(begin, size)]
        per_row = np.bincount(row, size, n_rows).astype(np.int64)
        return out, np.append(0, np.cumsum(per_row))

    def _rows_of(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Cache rows of the units, after adding those that are new; and the units that another with their hash keeps out."""
        eight, size = T.eights(data), ends - starts
        keys, first, inverse = np.unique(T.hash_ranges(data, starts, ends, False, T.BASES[0]), return_index=True, return_inverse=True)
        lead = first[inverse]
        odd = np.flatnonzero((size != size[lead]) | ~T.same_ranges(eight, starts, eight, starts[lead], np.minimum(size, size[lead])))
        starts, ends, size = starts[first], ends[first], size[first]
        at = self.table.find(keys)
        found = np.flatnonzero(at >= 0)
        row = at[found]
        text = np.ndarray((len(self.text) - 7,), "<u8", self.text, strides=(1,))
        same = self.text_size[row] == size[found]
        same[same] = T.same_ranges(eight, starts[found[same]], text, self.text_begin[row[same]].astype(np.int64), size[found[same]])
        at[found[~same]] = -1
        new = np.flatnonzero(at < 0)
        if len(new):
            ids, n_ids = self._encode_new(data, starts[new], ends[new])
            a, b = self.n_cached, self.n_cached + len(new)
            while b > len(self.keys):
                self.keys, self.begin, self.size, self.hits, self.text_begin, self.text_size = (np.concatenate([x, np.zeros_like(x)]) for x in (self.keys, self.begin, self.size, self.hits, self.text_begin, self.text_size))
            while self.used + len(ids) > len(self.values):
                self.values = np.concatenate([self.values, np.zeros_like(self.values)])
            n_bytes = size[new]
            while self.text_used + int(n_bytes.sum()) + 8 > len(self.text):
                self.text = np.concatenate([self.text, np.zeros_like(self.text)])
            self.keys[a:b], self.size[a:b], self.hits[a:b], self.text_size[a:b] = keys[new], n_ids, 0, n_bytes
            self.begin[a:b], self.text_begin[a:b] = self.used + np.cumsum(n_ids) - n_ids, self.text_used + np.cumsum(n_bytes) - n_bytes
            self.values[self.used : self.used + len(ids)] = ids
            self.used += len(ids)
            upto = self.text_used + int(n_bytes.sum())
            self.text[self.text_used : upto] = data[ragged(starts[new], n_bytes)]
            self.text_used, self.n_cached = upto, b
            at[new] = np.arange(a, b)
            self.table.add(keys[new], at[new])
        self.hits[at] += 1
        return at[inverse], odd

    def _encode_new(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray, at_once: int = 2000) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all units in turn, and their numbers. Units that begin with a space and have no white space next to it or
        at their end may be joined: the pattern cuts before each of them."""
        size = ends - starts
        second = data[np.minimum(starts + 1, len(data) - 1)]
        simple = (size > 1) & (data[starts] == 0x20) & ~_SPACE[second] & ~_SPACE[data[ends - 1]]
        n_ids = np.zeros(len(starts), np.int64)
        parts: list[np.ndarray] = [np.zeros(0, np.uint32)]
        join = np.flatnonzero(simple)
        if len(join):
            texts = []
            for i in range(0, len(join), at_once):
                j = join[i : i + at_once]
                texts.append(data[ragged(starts[j], size[j])].tobytes().decode("utf-8", "replace"))
            ids, width = self.joined(texts)
            unit_ends, upto = np.cumsum(size[join]), np.cumsum(width)
            k = np.minimum(np.searchsorted(upto, unit_ends), max(0, len(upto) - 1))
            if len(upto) and (upto[k] == unit_ends).all():
                n_ids[join] = np.diff(np.append(-1, k))
                parts.append(ids.astype(np.uint32))
            else:  # bytes that aren't UTF-8: one by one
                simple = np.zeros(len(starts), bool)
                join = join[:0]
        rest = np.flatnonzero(~simple)
        for u in rest:
            ids = self.alone(data[starts[u] : ends[u]].tobytes().decode("utf-8", "replace"))
            n_ids[u] = len(ids)
            parts.append(ids.astype(np.uint32))
        if len(rest):  # back into the order of the units
            order = np.concatenate([join, rest])
            flat = np.concatenate(parts)
            begin = np.zeros(len(starts), np.int64)
            begin[order] = np.cumsum(n_ids[order]) - n_ids[order]
            return flat[ragged(begin, n_ids)], n_ids
        return np.concatenate(parts), n_ids
