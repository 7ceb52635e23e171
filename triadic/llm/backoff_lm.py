"""Language-model scores from a weighted backoff automaton of smoothed n-grams.

*Model.* A context h is a run of fewer than ``order`` tokens; every text has a start token before it (only ever part of contexts) and an
end token behind it. With D the absolute discount, c the counts in training and T(h) the number of distinct tokens seen after h,
p(w | h) = max(c(hw) - D, 0) / c(h) + a(h) p(w | h'), a(h) = D T(h) / c(h), where h' is h without its first token; below all contexts
p(w) = (c(w) + 1) / (N + V + 1), any word included. A context that training never saw passes to h' at weight one.

*Automaton.* Every context seen in training is a state, and so is the root. A seen n-gram hw is an arc of weight log10 p(w | h) to the
longest state that ends it; every state has a failure arc of weight log10 a(h) to h'; the root has an arc for every word. A text
is read once from left to right: the state is carried along, failure arcs are taken until one of the states on the way has an arc for
the token, and the weights add up to the text's log10 probability. Many texts are read in step, as array work; a long text is
read in stretches at once, each entered ``order - 1`` tokens early from the root, which leads to the same state. Every state's arcs sum
to one.

*Scale.* No model is gathered anywhere. Each slice of documents asks for what its own texts can meet: its distinct n-grams go as
a trie, cut by hash buckets of their first words, to the buckets that count them (the counts that the slice adds travel along),
and the totals come back in the same order, so that each slice holds just its part of the automaton. Slices are staged as rows of word
numbers: texts are cut into words once, and every pass sees the same slices, wherever it runs. N-grams after very
frequent contexts would crowd in one bucket, so those few contexts (at most 2/share of each length, by a pre-pass) are cut off the tries: what
follows them is dealt by the hash of the longer run, and their T is summed over buckets. All counts cover the whole corpus.

Words are 64-bit hashes (a bucket's number stands for the first four bits at least); among those after the same run (which isn't a very frequent one) a common word (of at most ``COMMON``,
by a pre-pass) is told by its place in a table, any other by 32 bits of its hash, from the third word of a run on by 24: equal ones share a count, which moves a weight a little and no
base score. Answers are what the other slices add. The questions are deleted once their answers are staged.

Defined cases: null and empty texts are the end token alone; a null doc_id is not learned from unless ``learn`` says so;
null and repeated doc_ids are rows of their own. Without training texts N and V are 0. Extra columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from math import log10

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkit as T
from .staging import buckets, staged

START, END = (np.uint64(0x5C0FFEE5C0FFEE01), np.uint64(0x5C0FFEE5C0FFEE02))
SLICE = 6 << 20
COMMON = 1 << 15  # words that questions name by their place in a table, at most
_KEY = 7  # bytes of a root's hash within a bucket, which tells the highest bits


def _width(depth: int) -> int:
    """Bytes that tell a word among those after the same run, by its depth below the first word of a bucket's trie."""
    return 4 if depth == 1 else 3


def _codes(vocab: np.ndarray, common: np.ndarray, depth: int) -> np.ndarray:
    """Of each word its place among the common ones; of any other the low bytes of its hash, behind all places."""
    by = np.argsort(common)
    at = np.minimum(np.searchsorted(common[by], vocab), len(common) - 1)
    rare = np.uint64(len(common)) + (vocab & np.uint64((1 << 8 * _width(depth)) - 1))
    return np.where(common[by][at] == vocab, by[at].astype(np.uint64), rare)


def pack_codes(codes: np.ndarray, n_common: int, depth: int) -> bytes:
    """Places byte by byte (one place for all rare words), then the rare words' bytes."""
    place = np.minimum(codes, np.uint64(n_common)).astype("<u2").view(np.uint8)
    low, high = squeezed(place[::2].tobytes()), squeezed(place[1::2].tobytes())
    return T.varint(len(low)) + low + T.varint(len(high)) + high + T.pack_keys(codes[codes >= n_common] - np.uint64(n_common), _width(depth))


def unpack_codes(data: bytes, n_common: int, depth: int) -> np.ndarray:
    planes, at = [], 0
    for _ in range(2):
        n, at = T.read_varint(data, at)
        planes.append(np.frombuffer(unsqueezed(data[at : at + n]), np.uint8).astype(np.uint64))
        at += n
    out = planes[0] | planes[1] << np.uint64(8)
    out[out == n_common] += T.unpack_keys(data[at:], _width(depth))
    return out


_PACKED = "batch long, bucket int, data binary"
_PACKED_SCHEMA = pa.schema([("batch", pa.int64()), ("bucket", pa.int32()), ("data", pa.binary())])
_SLICE = "batch long, doc_ids array<long>, held array<boolean>, learn array<boolean>, sizes array<int>, tokens binary, vocab binary"
_SLICE_SCHEMA = pa.schema([("batch", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("held", pa.list_(pa.bool_())), ("learn", pa.list_(pa.bool_())), ("sizes", pa.list_(pa.int32())), ("tokens", pa.binary()), ("vocab", pa.binary())])
_SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _tokens(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of all rows with the end token after each row, and the rows' numbers of tokens."""
    w = T.words(column, lower=True)
    size = w.counts + 1
    out = np.full(int(size.sum()), END)
    last = np.zeros(len(out), bool)
    last[np.cumsum(size) - 1] = True
    out[~last] = w.hash
    return out, size


class Trie:
    """The n-grams of a slice's texts, the start token before each text. Level k holds the distinct runs of k + 1 tokens: ``parent`` is the
    run less its last token (at level k - 1), ``word`` the number of its last token, ``key`` its hash, and ``at`` tells
    for every place of the texts which run ends there, -1 where the text has too few tokens."""

    def __init__(self, vocab: np.ndarray, number: np.ndarray, size: np.ndarray, order: int):
        self.vocab, self.number, self.size, self.order = vocab, number, size, order
        n, v = len(number) + len(size), np.int64(len(vocab))
        first = np.cumsum(size) - size + np.arange(len(size))
        token = np.ones(n, bool)
        token[first] = False
        seq = np.full(n, np.searchsorted(vocab, START), np.int64)
        seq[token] = number
        place = np.arange(n) - np.repeat(first, size + 1)
        self.row = np.repeat(np.arange(len(size)), size + 1)
        self.at, self.parent, self.word, self.key = [seq], [np.zeros(0, np.int64)], [np.arange(len(vocab))], [vocab]
        for k in range(1, order):
            has = np.flatnonzero(place >= k)
            code, inverse = np.unique(self.at[-1][has - 1] * v + seq[has], return_inverse=True)
            at = np.full(n, -1)
            at[has] = inverse
            self.at.append(at)
            self.parent.append(code // v)
            self.word.append(code % v)
            self.key.append(T.joined(self.key[-1][self.parent[k]], vocab[self.word[k]]))

    @classmethod
    def of(cls, column: pa.Array, order: int) -> Trie:
        tokens, size = _tokens(column)
        vocab, number = np.unique(np.append(tokens, START), return_inverse=True)
        return cls(vocab, number[:-1], size, order)

    def counts(self, k: int, weight: np.ndarray | None = None) -> np.ndarray:
        """How often each run of level k occurs, in rows of weight one."""
        has = self.at[k] >= 0
        return np.bincount(self.at[k][has], None if weight is None else weight[self.row[has]], len(self.word[k])).astype(np.int64)

    def suffix(self, k: int) -> np.ndarray:
        """Of each run of level k, the run without its first token, at level k - 1."""
        has = self.at[k] >= 0
        out = np.empty(len(self.word[k]), np.int64)
        out[self.at[k][has]] = self.at[k - 1][has]
        return out

    def hot_numbers(self, hot: np.ndarray) -> list[np.ndarray]:
        """For all levels but the last, the place of each run among the hot contexts, -1 for none."""
        out = []
        for key in self.key[:-1]:
            at = np.minimum(np.searchsorted(hot, key), len(hot) - 1)
            out.append(np.where(hot[at] == key, at, -1))
        return out

    def groups(self, hot_of: list[np.ndarray]) -> list[list[np.ndarray]]:
        """Tries of which no part follows a hot context: group g has its roots at level g, in the order of their keys (all
        words for g = 0, else the runs after hot contexts), and below each level those after runs that aren't hot, in these runs' order."""
        out = []
        for g in range(self.order):
            roots = np.arange(len(self.vocab))
            if g:
                roots = np.flatnonzero(hot_of[g - 1][self.parent[g]] >= 0)
                roots = roots[np.argsort(self.key[g][roots], kind="stable")]
            levels = [roots]
            for k in range(g + 1, self.order):
                rank = np.full(len(self.word[k - 1]), -1)
                rank[levels[-1]] = np.arange(len(levels[-1]))
                rank[hot_of[k - 1] >= 0] = -1
                above = rank[self.parent[k]]
                kids = np.flatnonzero(above >= 0)
                levels.append(kids[np.argsort(above[kids], kind="stable")])
            out.append(levels)
        return out


def squeezed(data: bytes) -> bytes:
    """The size, doubled and one more if what follows isn't compressed, as in few bytes."""
    out = pa.compress(data, "zstd", asbytes=True) if len(data) > 128 else data
    return T.varint(2 * len(data)) + out if len(out) < len(data) else T.varint(2 * len(data) + 1) + data


def unsqueezed(data: bytes) -> bytes:
    n, at = T.read_varint(data, 0)
    return data[at:] if n & 1 else pa.decompress(data[at:], n >> 1, "zstd", asbytes=True)


def frame(parts: list[bytes]) -> bytes:
    return squeezed(b"".join(x for p in parts for x in (T.varint(len(p)), p)))


def unframe(data: bytes) -> list[bytes]:
    data = unsqueezed(data)
    out, at = [], 0
    while at < len(data):
        n, at = T.read_varint(data, at)
        out.append(data[at : at + n])
        at += n
    return out


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    part = TaskContext.get().partitionId()
    for k, s in enumerate(T.slices(batches, "text", SLICE)):
        trie = Trie.of(s.column("text"), 1)
        one = lambda a, t: pa.ListArray.from_arrays(pa.array([0, len(a)], pa.int32()), a.cast(t))
        # words by falling count, and their numbers byte by byte: the high bytes are nearly all the same
        by = np.argsort(-np.bincount(trie.number, minlength=len(trie.vocab)), kind="stable")
        place = np.empty(len(by), np.int64)
        place[by] = np.arange(len(by))
        width = next(k for k in (1, 2, 3, 4) if len(by) <= 1 << 8 * k)
        tokens = bytes([width]) + squeezed(np.ascontiguousarray(place[trie.number].astype("<u4").view(np.uint8).reshape(-1, 4)[:, :width].T).tobytes())
        yield pa.RecordBatch.from_arrays(
            [pa.array([part << 24 | k]), one(s.column("doc_id"), pa.int64()), one(s.column("held"), pa.bool_()), one(s.column("learn"), pa.bool_()), one(pa.array(trie.size), pa.int32()),
             pa.array([tokens]), pa.array([trie.vocab[by].tobytes()])], schema=_SLICE_SCHEMA)


def _trie(row: dict, order: int) -> Trie:
    vocab = np.frombuffer(row["vocab"], np.uint64)
    planes = np.frombuffer(unsqueezed(row["tokens"][1:]), np.uint8).reshape(row["tokens"][0], -1)
    place = sum(p.astype(np.int64) << 8 * k for k, p in enumerate(planes))
    by = np.argsort(vocab)
    number = np.empty(len(by), np.int64)
    number[by] = np.arange(len(by))
    return Trie(vocab[by], number[place], np.array(row["sizes"], np.int64), order)


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    for b in batches:
        for i in range(b.num_rows):
            yield b.slice(i, 1).to_pylist()[0]
            T.release()


def _frequent(share: float, order: int):
    """Contexts that make up at least half the share in a slice, and its common words, whatever they precede."""
    schema = pa.schema([("word", pa.bool_()), ("key", pa.int64()), ("n", pa.int64()), ("total", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(batches):
            trie = _trie(row, order - 1)
            keys, counts = [np.zeros(1, np.int64)], [np.zeros(1, np.int64)]
            for k in range(order - 1):
                n = trie.counts(k)
                often = n >= max(2, share / 2 * len(trie.number))
                keys.append(trie.key[k][often].view(np.int64))
                counts.append(n[often])
            n = trie.counts(0)
            often = n >= max(2, len(trie.number) / (2 * COMMON))
            keys.append(trie.vocab[often].view(np.int64))
            counts.append(n[often])
            key = np.concatenate(keys)
            word = np.arange(len(key)) >= len(key) - len(keys[-1])
            yield pa.RecordBatch.from_arrays([pa.array(word), pa.array(key), pa.array(np.concatenate(counts)), pa.array(np.append(len(trie.number), np.zeros(len(key) - 1, np.int64)))], schema=schema)

    return run


def _commonest(words: DataFrame, most: int) -> np.ndarray:
    """The words whose counts reach the least power of 2^(1/8) that at most so many reach, by falling count: the driver gets no more."""
    words = words.withColumn("power", F.floor(F.log2("n") * 8))
    least, n = None, 0
    for r in sorted(words.groupBy("power").count().collect(), reverse=True):
        n += r["count"]
        if n > most:
            break
        least = r.power
    found = [] if least is None else sorted((-r.n, r.key) for r in words.filter(F.col("power") >= least).collect())
    return np.array([k for _, k in found], np.int64).view(np.uint64)


def _ask(n_buckets: int, hot: np.ndarray, common: np.ndarray, order: int):
    """A row for each bucket that a slice has runs in. Its parts, for every group: the roots' keys, their contexts' hot numbers (but for group 0),
    and for every level the words (but for the roots), the counts, and (but for the last) how many runs follow each."""
    shift = np.uint64(64 - (n_buckets.bit_length() - 1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(batches):
            batch, trie, learn = row["batch"], _trie(row, order), np.array(row["learn"], np.float64)
            counts = [trie.counts(k, learn) for k in range(order)]
            hot_of = trie.hot_numbers(hot)
            codes = {w: _codes(trie.vocab, common, d) for d in range(1, order) for w in [_width(d)]}
            parts = []  # (place of each bucket's cut, how to pack what lies between)
            for g, levels in enumerate(trie.groups(hot_of)):
                key = trie.key[g][levels[0]]
                cut = np.searchsorted(key >> shift, np.arange(n_buckets + 1, dtype=np.uint64))
                parts.append((cut, key, lambda a: T.pack_keys(a, _KEY)))
                if g:
                    parts.append((cut, hot_of[g - 1][trie.parent[g][levels[0]]], T.pack_ints))
                for d, nodes in enumerate(levels):
                    k = g + d
                    if d:
                        parts.append((cut, codes[_width(d)][trie.word[k][nodes]], lambda a, d=d: pack_codes(a, len(common), d)))
                    parts.append((cut, counts[k][nodes], T.pack_ints))
                    if k < order - 1:
                        rank = np.full(len(trie.word[k]), -1)
                        rank[nodes] = np.arange(len(nodes))
                        follow = np.bincount(rank[trie.parent[k + 1][levels[d + 1]]], minlength=len(nodes))
                        parts.append((cut, follow, T.pack_ints))
                        cut = np.append(0, np.cumsum(follow))[cut]
            some = np.flatnonzero(np.any([c[1:] > c[:-1] for c, _, _ in parts], axis=0))
            rows = [frame([pack(a[c[b] : c[b + 1]]) for c, a, pack in parts]) for b in some.tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(rows), batch)), pa.array(some.astype(np.int32)), pa.array(rows, pa.binary())], schema=_PACKED_SCHEMA)

    return run


def _count(order: int, start_bucket: int, n_common: int):
    """One bucket: totals over all slices, told to each slice, less what the slice itself adds, in the order of its question (for every
    group and level the counts, and but for the last level the numbers of distinct tokens after); and a row (batch -1) with the bucket's tokens, its
    distinct words, and the numbers of distinct tokens after hot contexts."""

    def run(table: pa.Table) -> pa.Table:
        batch, bucket = table.column("batch").to_pylist(), table.column("bucket")[0].as_py()
        asked = [iter(unframe(x)) for x in table.column("data").to_pylist()]
        told: list[list[bytes]] = [[] for _ in asked]
        stats, hot_ids, hot_types = np.zeros(2, np.int64), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]

        def every(read) -> list[np.ndarray]:
            return [read(next(x)) for x in asked]

        def tell(values: np.ndarray, size: list[int]) -> None:
            at = 0
            for t, n in zip(told, size, strict=True):
                t.append(T.pack_ints(values[at : at + n]))
                at += n

        for g in range(order):
            key, now = np.unique(np.concatenate(every(lambda b: T.unpack_keys(b, _KEY))), return_inverse=True)
            hot = np.concatenate(every(T.unpack_ints)) if g else None
            n, above, before = len(key), None, None  # before: of each question the one it follows
            for d in range(order - g):
                if d:
                    bits = np.uint64(8 * _width(d) + 1)
                    word = np.concatenate(every(lambda b, d=d: unpack_codes(b, n_common, d)))
                    code, inverse = np.unique(now[before].astype(np.uint64) << bits | word, return_inverse=True)
                    above, n_above, up, now, n = (code >> bits).astype(np.int64), n, now, inverse, len(code)
                counts = every(T.unpack_ints)
                size, own = [len(c) for c in counts], np.concatenate(counts)
                total = np.bincount(now, own, n).astype(np.int64)
                if d:
                    tell(np.bincount(above[total > 0], minlength=n_above)[up] - np.bincount(before[own > 0], minlength=len(up)), sizes)
                elif g == 0:
                    real = key != T.unpack_keys(T.pack_keys(np.array([START]), _KEY), _KEY)[0] if bucket == start_bucket else np.ones(n, bool)
                    stats += [total[real].sum(), (total[real] > 0).sum()]
                else:
                    of = np.empty(n, np.int64)
                    of[now] = hot
                    which, types = np.unique(of[total > 0], return_counts=True)
                    hot_ids.append(which)
                    hot_types.append(types)
                tell(total[now] - own, size)
                if g + d < order - 1:
                    before, sizes = np.repeat(np.arange(len(now)), np.concatenate(every(T.unpack_ints))), size
        rows = [frame([T.pack_ints(stats), T.pack_ints(np.concatenate(hot_ids)), T.pack_ints(np.concatenate(hot_types))]), *map(frame, told)]
        T.release()
        return pa.Table.from_arrays([pa.array([-1, *batch], pa.int64()), pa.array([bucket] * len(rows), pa.int32()), pa.array(rows, pa.binary())], schema=_PACKED_SCHEMA)

    return run


def _totals(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, n): tokens (id -1), distinct words (-2), and by hot number the distinct tokens after a context."""
    for b in batches:
        for x in b.column("data").to_pylist():
            stats, ids, types = map(T.unpack_ints, unframe(x))
            yield pa.RecordBatch.from_arrays([pa.array(np.append([-1, -2], ids)), pa.array(np.append(stats, types))], ["id", "n"])


class Automaton:
    """The part of the automaton that a slice's texts can meet. State 0 is the root."""

    def __init__(self, trie: Trie, counts: list[np.ndarray], types: list[np.ndarray], n_tokens: int, n_words: int, discount: float):
        self.order, self.width = trie.order, np.int64(len(trie.vocab))
        p = (counts[0] + 1.0) / (n_tokens + n_words + 1.0)
        self.root = np.log10(p)
        end = np.searchsorted(trie.vocab, END)
        state, fail, weight, n = [], [np.zeros(1, np.int64)], [np.zeros(1)], 1
        codes, weights, nexts = [np.full(1, -1)], [np.zeros(1)], [np.zeros(1, np.int64)]  # the first arc matches nothing
        for k in range(trie.order):
            suffix = trie.suffix(k) if k else None
            if k:  # arcs, in the order of their states and words
                c = counts[k - 1][trie.parent[k]]
                below = p[suffix]
                p = np.where(c > 0, (np.maximum(counts[k] - discount, 0) + discount * types[k - 1][trie.parent[k]] * below) / np.maximum(c, 1), below)
                seen = counts[k] > 0
                codes.append(state[k - 1][trie.parent[k][seen]] * self.width + trie.word[k][seen])
                weights.append(np.log10(p[seen]))
            if k < trie.order - 1:
                known = np.flatnonzero((counts[k] > 0) & (trie.word[k] != end))
                state.append(np.zeros(len(trie.word[k]), np.int64))
                state[k][known] = n + np.arange(len(known))
                fail.append(state[k - 1][suffix[known]] if k else np.zeros(len(known), np.int64))
                weight.append(np.log10(discount * types[k][known] / counts[k][known]))
                n += len(known)
            if k:
                nexts.append(state[k][seen] if k < trie.order - 1 else state[k - 1][suffix[seen]])
        self.code, self.weight, self.next = map(np.concatenate, (codes, weights, nexts))
        self.fail, self.fail_weight = np.concatenate(fail), np.concatenate(weight)
        self.after_root = state[0] if state else np.zeros(len(trie.vocab), np.int64)
        self.start = int(self.after_root[np.searchsorted(trie.vocab, START)])

    def step(self, state: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Each state reads its word: (next states, weights)."""
        total, out = np.zeros(len(state)), self.after_root[word]
        todo, s = np.arange(len(state)), state
        while True:
            root = s == 0
            total[todo[root]] += self.root[word[todo[root]]]
            todo, s = todo[~root], s[~root]
            if not len(todo):
                return out, total
            code = s * self.width + word[todo]
            at = np.minimum(np.searchsorted(self.code, code), len(self.code) - 1)
            hit = self.code[at] == code
            total[todo[hit]] += self.weight[at[hit]]
            out[todo[hit]] = self.next[at[hit]]
            todo, s = todo[~hit], s[~hit]
            total[todo] += self.fail_weight[s]
            s = self.fail[s]

    def read(self, number: np.ndarray, size: np.ndarray, stretch: int = 256) -> np.ndarray:
        """log10 probability of each text, whose words' numbers follow one another."""
        n_parts = -(-size // stretch)
        owner = np.repeat(np.arange(len(size)), n_parts)
        j = np.arange(len(owner)) - np.repeat(np.cumsum(n_parts) - n_parts, n_parts)
        length = np.minimum(stretch, size[owner] - j * stretch)
        by = np.argsort(-length, kind="stable")
        owner, j, length = owner[by], j[by], length[by]
        begin = (np.cumsum(size) - size)[owner] + j * stretch
        state, score = np.where(j == 0, self.start, 0), np.zeros(len(owner))
        later = np.flatnonzero(j)
        for t in range(self.order - 1, 0, -1):
            state[later] = self.step(state[later], number[begin[later] - t])[0]
        for t in range(int(length.max(initial=0))):
            n = int(np.searchsorted(-length, -t))
            state[:n], w = self.step(state[:n], number[begin[:n] + t])
            score[:n] += w
        return np.bincount(owner, score, len(size))


def _score(n_tokens: int, n_words: int, hot: np.ndarray, hot_types: np.ndarray, discount: float, order: int):
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def run(read: pa.Table, told: pa.Table) -> pa.Table:
        if not read.num_rows:
            return schema.empty_table()
        r = read.to_pylist()[0]
        told = told.sort_by("bucket")
        answers = [iter(unframe(x)) for x in told.column("data").to_pylist()]
        trie = _trie(r, order)
        size = trie.size
        learn = np.array(r["learn"], np.float64)
        counts = [trie.counts(k, learn) for k in range(order)]
        types = [np.bincount(trie.parent[k + 1][counts[k + 1] > 0], minlength=len(trie.word[k])) for k in range(order - 1)]
        hot_of = trie.hot_numbers(hot)
        take = lambda: np.concatenate([T.unpack_ints(next(a)) for a in answers])
        for g, levels in enumerate(trie.groups(hot_of)):  # answers come in the order in which they were asked for
            for d, nodes in enumerate(levels):
                if d:
                    types[g + d - 1][levels[d - 1]] += take()
                counts[g + d][nodes] += take()
        for k, of in enumerate(hot_of):
            types[k][of >= 0] = hot_types[of[of >= 0]]
        a = Automaton(trie, counts, types, n_tokens, n_words, discount)
        score = a.read(trie.number, size)
        T.release()
        row = np.repeat(np.arange(len(size)), size)
        base, known = np.bincount(row, a.root[trie.number], len(size)), np.bincount(row, counts[0][trie.number] > 0, len(size)).astype(np.int64)
        return pa.Table.from_arrays(
            [pa.array(r["doc_ids"], pa.int64()), pa.array(r["held"], pa.bool_()), pa.array(size), pa.array(known), pa.array(np.full(len(size), n_tokens)), pa.array(base), pa.array(score)], schema=schema)

    return run


def scores(docs: DataFrame, learn: Column, held_out: Column, order: int = 3, discount: float = 0.75, hot_share: float = 1 / 2000, bucket_bytes: int = 4 << 20) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score: one row for each row of docs."""
    if order < 2:
        raise ValueError("the order must be 2 or more")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(learn, F.lit(False)).alias("learn"), F.coalesce(held_out, F.lit(False)).alias("held"))
    rows, n = buckets(rows, bucket_bytes)
    slices = staged(rows.mapInArrow(_slices, _SLICE), "slices", "zstd")
    often = slices.mapInArrow(_frequent(hot_share, order), "word boolean, key long, n long, total long").groupBy("word", "key").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
    often = staged(often, "often", free=True)
    all_tokens = often.agg(F.sum("total")).first()[0] or 0
    # at most 2 / hot_share contexts of each length reach half the share
    found = [r.key for r in often.filter(~F.col("word") & (F.col("n") > 0) & (F.col("n") >= hot_share / 2 * all_tokens)).collect()]
    hot = np.unique(np.append(np.array(found, np.int64).view(np.uint64), START))
    common = np.append(_commonest(often.filter("word"), COMMON - 1), START)
    asked = slices.mapInArrow(_ask(n, hot, common, order), _PACKED)
    told = staged(asked.groupBy("bucket").applyInArrow(_count(order, int(START) >> 65 - n.bit_length(), len(common)), _PACKED), "counts", "zstd", free=True)
    sums = {r.id: r.n for r in told.filter("batch = -1").mapInArrow(_totals, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()}
    hot_types = np.array([sums.get(i, 0) for i in range(len(hot))], np.int64)
    score = _score(sums.get(-1, 0), sums.get(-2, 0), hot, hot_types, discount, order)
    return slices.groupBy("batch").cogroup(told.filter("batch >= 0").groupBy("batch")).applyInArrow(score, _SCORES)


class Reference:
    """The definition, by dictionaries, on a small input: p(token, history) and the scores of texts."""

    def __init__(self, rows: list[tuple[int, str | None]], learn: set[int], order: int = 3, discount: float = 0.75):
        self.texts = {d: [bytes(c + 32 if 65 <= c <= 90 else c for c in w) for w in (t or "").encode().split()] + ["end"] for d, t in rows}
        self.order, self.discount, self.seen, self.context, self.types = order, discount, Counter(), Counter(), Counter()
        for d in learn:
            s = ["start", *self.texts[d]]
            for i in range(1, len(s)):
                for k in range(min(order, i + 1)):
                    self.seen[tuple(s[i - k : i + 1])] += 1
        for run, n in self.seen.items():
            self.context[run[:-1]] += n
            self.types[run[:-1]] += 1
        self.total, self.kinds = self.context[()], self.types[()]

    def p(self, w, h: tuple) -> float:
        h = h[max(0, len(h) - self.order + 1) :]
        if not h:
            return (self.seen[(w,)] + 1) / (self.total + self.kinds + 1)
        below, c = self.p(w, h[1:]), self.context[h]
        return below if not c else max(self.seen[(*h, w)] - self.discount, 0) / c + self.discount * self.types[h] / c * below

    def scores(self) -> dict[int, tuple]:
        """{doc_id: (n_tokens, n_known, train_tokens, base, score)}, token by token."""
        out = {}
        for d, ws in self.texts.items():
            s = ["start", *ws]
            base = sum(log10(self.p(w, ())) for w in ws)
            score = sum(log10(self.p(s[i], tuple(s[max(0, i - self.order + 1) : i]))) for i in range(1, len(s)))
            out[d] = (len(ws), sum(self.seen[(w,)] > 0 for w in ws), self.total, base, score)
        return out
