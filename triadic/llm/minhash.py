"""Near-duplicate documents: fast similarity sketches, banding, exact verification, components.

*Sketch.* A document's set (hashes of its distinct word shingles) fills ``bands * rows`` coordinates in rounds: in round
i every element hashes to a coordinate and a value that ranks after all values of earlier rounds; after as many rounds
as there are coordinates, round t + j sends every element to coordinate j, so each coordinate is filled after twice
that number of rounds at the latest, whatever the set's size. Rounds stop once a sketch is full, after about
1 + t log t / n of them for n elements. Each coordinate agrees between two sets with their Jaccard similarity.

*Classes.* Documents with equal sets form a class, found by a pre-aggregated group-by on a 128-bit digest of the set's hashes;
only the smallest doc_id of a class goes on, so groups of exact copies cost nothing further.

*Candidates.* Band hashes meet in buckets. A slice links equal bands among its own rows to its smallest row and sends one
entry per band hash, so a hot band sends one entry per slice. Connected components of these links are the candidate groups:
all rows of a group that could be similar are in the same one.

*Verification on full sets.* A shingle is told by two independent 64-bit hashes. A group is searched breadth first with exact set intersections: a row is compared with those not reached yet,
so a group of m copies of one text takes m comparisons and no pairs are emitted. Groups whose sets exceed
``group_shingles``, or whose rows times shingles exceed ``group_work``, are dealt over tasks: a few pivots are compared with all rows in chunks, and then all rows outside
the largest component are compared with every row, which leaves out no pair across components.

Defined cases: a text of fewer words than a shingle is one shingle; no words or null: the set is empty, the document its own component. A null
doc_id is linked with nothing (component null, kept true). Rows sharing a doc_id are sets of the same document:
each row's own set decides its component. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as T
from .components import components
from .staging import buckets, staged

_FULL = np.iinfo(np.uint64).max
_OTHER = 0x165667B19E3779F9  # seed of the second hashes of shingles


def sets(column: pa.Array, shingle: int) -> list[np.ndarray]:
    """Each row's distinct shingles as two rows of hashes, sorted by the first; the second is independent of it."""
    w = T.words(column, lower=True)
    second = w.second()
    whole, other = T.grams(w.hash, shingle), T.grams(second, shingle, _OTHER)
    out = []
    for a, n in zip(w.first[:-1].tolist(), w.counts.tolist(), strict=True):
        if n >= shingle:
            b = a + n - shingle + 1
            order = np.argsort(whole[a:b])
            found = np.stack([whole[a:b][order], other[a:b][order]])
            out.append(found[:, T.runs(found[0])[:-1]])
        elif n:
            # shorter runs use seeds of their own: they never equal a full shingle
            out.append(np.stack([T.grams(w.hash[a : a + n], n, T.BASES[0] + 2 * n), T.grams(second[a : a + n], n, _OTHER + 2 * n)]))
        else:
            out.append(np.zeros((2, 0), np.uint64))
    return out


def digest(s: np.ndarray) -> bytes:
    return hashlib.blake2b(s.tobytes(), digest_size=16).digest()


def unpacked(items: list[bytes]) -> list[np.ndarray]:
    return [np.frombuffer(x, np.uint64).reshape(2, -1) for x in items]


def sketches(found: list[np.ndarray], t: int) -> np.ndarray:
    """One row of t coordinates for each (non-empty) set."""
    size = np.array([len(s) for s in found])
    out = np.full((len(found), t), _FULL, np.uint64)
    flat = out.ravel()
    item, owner = np.concatenate(found), np.repeat(np.arange(len(found)), size)
    for i in range(2 * t):
        if not len(item):
            break
        x = T.mix(item + np.uint64((i + 1) * 0x9E3779B97F4A7C15 & T.MASK))
        place = ((x >> np.uint64(40)) * np.uint64(t) >> np.uint64(24)).astype(np.int64) if i < t else i - t
        np.minimum.at(flat, owner * t + place, np.uint64(i << 40) | (x & np.uint64((1 << 40) - 1)))
        left = (out == _FULL).any(axis=1)
        if not left.all():
            stay = left[owner]
            item, owner = item[stay], owner[stay]
    return out


def _sketch(shingle: int, bands: int, rows: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("digest", pa.binary()), ("bands", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "text", 2 << 20):
            found = sets(part.column("text"), shingle)
            full = [i for i, s in enumerate(found) if s.shape[1]]
            keys: list[bytes | None] = [None] * len(found)
            if full:
                s = sketches([found[i][0] for i in full], bands * rows).reshape(len(full), bands, rows)
                h = np.full((len(full), bands), np.uint64(1))
                for r in range(rows):
                    h = T.mix(h * np.uint64(T.BASES[0]) + s[:, :, r])
                h += np.arange(bands, dtype=np.uint64) * np.uint64(T.BASES[1])
                h = T.mix(h)
                for k, i in enumerate(full):
                    keys[i] = h[k].tobytes()
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id"), pa.array([x.shape[1] for x in found], pa.int64()), pa.array([digest(x) if x.shape[1] else None for x in found], pa.binary()), pa.array(keys, pa.binary())], schema=schema)

    return run


_LINK = pa.schema([("bucket", pa.int32()), ("a", pa.binary()), ("b", pa.binary())])
_EDGE = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def _bands_of(n_buckets: int):
    """Entries (kind of row: bucket >= 0) and links found within the slice (bucket -1 - number)."""
    shift = np.uint64(64 - (n_buckets.bit_length() - 1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "bands", 4 << 20):
            _, raw = T.buffers(part.column("bands"))
            key = raw.view(np.uint64) if raw.flags.aligned and not raw.ctypes.data % 8 else np.frombuffer(raw.tobytes(), np.uint64)
            ids = part.column("rep").to_numpy()
            rep = np.repeat(ids, len(key) // len(ids))
            order = np.lexsort((rep, key))
            key, rep = key[order], rep[order]
            edges = T.runs(key)
            lead, size = edges[:-1], np.diff(edges)
            low = np.repeat(rep[lead], size)
            linked = low != rep
            links = np.unique(np.stack([rep[linked], low[linked]], 1), axis=0) if linked.any() else np.zeros((0, 2), np.int64)
            rows = [(int(b) % n_buckets, None, links[i : i + 4096].tobytes()) for b, i in enumerate(range(0, len(links), 4096))]
            key, rep = key[lead], rep[lead]
            bucket = (key >> shift).astype(np.int64)
            cuts = T.runs(bucket)
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                by = np.argsort(rep[a:b], kind="stable")
                rows.append((int(bucket[a]), T.pack_keys(key[a:b][by], 7), T.pack_ints(rep[a:b][by])))
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(_LINK)], schema=_LINK)

    return run


def _meet(table: pa.Table) -> pa.Table:
    keys, reps, links = [], [], [np.zeros((0, 2), np.int64)]
    for a, b in zip(table.column("a").to_pylist(), table.column("b").to_pylist(), strict=True):
        if a is None:
            links.append(np.frombuffer(b, np.int64).reshape(-1, 2))
        else:
            keys.append(T.unpack_keys(a, 7))
            reps.append(T.unpack_ints(b))
    if keys:
        key, rep = np.concatenate(keys), np.concatenate(reps)
        order = np.lexsort((rep, key))
        key, rep = key[order], rep[order]
        edges = T.runs(key)
        low = np.repeat(rep[edges[:-1]], np.diff(edges))
        linked = low != rep
        links.append(np.stack([rep[linked], low[linked]], 1))
    out = np.unique(np.concatenate(links), axis=0)
    return pa.Table.from_arrays([pa.array(out[:, 0].copy()), pa.array(out[:, 1].copy())], schema=_EDGE)


def similar(common: np.ndarray, n: np.ndarray, m: np.ndarray | int, percent: int) -> np.ndarray:
    return 100 * common >= percent * (n + m - common)


def _common(pivot: np.ndarray, item: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """How many of each segment's items are in the pivot's set, by both hashes; segments aren't empty."""
    at = np.minimum(np.searchsorted(pivot[0], item[0]), pivot.shape[1] - 1)
    return np.add.reduceat(((pivot[0][at] == item[0]) & (pivot[1][at] == item[1])).astype(np.int64), edges)


def linked_groups(found: list[np.ndarray], percent: int) -> np.ndarray:
    """Component number of each set, by breadth-first search with exact comparisons."""
    n = len(found)
    size = np.array([s.shape[1] for s in found])
    label = np.full(n, -1)
    for seed in range(n):
        if label[seed] >= 0:
            continue
        label[seed] = seed
        queue = [seed]
        while queue:
            p = queue.pop()
            rest = np.flatnonzero((label < 0) & (100 * np.minimum(size, size[p]) >= percent * np.maximum(size, size[p])))
            if not len(rest):
                continue
            item = np.concatenate([found[i] for i in rest], 1)
            edges = np.append(0, np.cumsum(size[rest])[:-1])
            hit = rest[similar(_common(found[p], item, edges), size[rest], size[p], percent)]
            label[hit] = seed
            queue.extend(hit.tolist())
    return label


def _solve(percent: int):
    """One candidate group with its sets: each row with the smallest row of its component."""

    def run(table: pa.Table) -> pa.Table:
        reps = table.column("rep").to_numpy()
        found = unpacked(table.column("items").to_pylist())
        order = np.argsort(reps, kind="stable")
        label = linked_groups([found[i] for i in order], percent)
        return pa.Table.from_arrays([pa.array(reps[order]), pa.array(reps[order][label])], schema=_EDGE)

    return run


def _with_items(shingle: int):
    schema = pa.schema([("rep", pa.int64()), ("grp", pa.int64()), ("items", pa.binary()), ("n_items", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "text", 2 << 20):
            found = sets(part.column("text"), shingle)
            want = part.column("digest").to_pylist()
            keep = [i for i, s in enumerate(found) if digest(s) == want[i]]
            part = part.take(pa.array(keep, pa.int64()))
            yield pa.RecordBatch.from_arrays(
                [part.column("rep"), part.column("grp"), pa.array([found[i].tobytes() for i in keep], pa.binary()), pa.array([found[i].shape[1] for i in keep], pa.int64())], schema=schema)

    return run


def _against(percent: int):
    """Rows of one chunk of a large group against some pivots: a spanning forest of the links found."""

    def run(members: pa.Table, pivots: pa.Table) -> pa.Table:
        out: list[tuple[int, int]] = []
        if members.num_rows and pivots.num_rows:
            reps = members.column("rep").to_numpy()
            found = unpacked(members.column("items").to_pylist())
            size = np.array([s.shape[1] for s in found])
            item, edges = np.concatenate(found, 1), np.append(0, np.cumsum(size)[:-1])
            parent: dict[int, int] = {}

            def root(x: int) -> int:
                while parent.setdefault(x, x) != x:
                    parent[x] = x = parent[parent[x]]
                return x

            for p, s in zip(pivots.column("rep").to_pylist(), pivots.column("items").to_pylist(), strict=True):
                pivot = unpacked([s])[0]
                for x in reps[similar(_common(pivot, item, edges), size, pivot.shape[1], percent)].tolist():
                    a, b = root(x), root(p)
                    if a != b:
                        parent[a] = b
                        out.append((x, p))
        return pa.Table.from_arrays([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int64())], schema=_EDGE)

    return run


def _large(rows: DataFrame, percent: int, group_shingles: int, n_pivots: int) -> DataFrame:
    """rows(rep, grp, items, n_items) of groups too large for a task -> links (a, b) that span their components."""
    chunks = rows.groupBy("grp").agg(F.ceil(F.sum("n_items") / group_shingles).cast("int").alias("n_chunks"))
    rows = rows.join(chunks, "grp").withColumn("chunk", F.pmod(F.xxhash64("rep"), F.col("n_chunks")).cast("int"))
    rows = staged(rows, "sets")

    def compared(pivots: DataFrame, width: int) -> DataFrame:
        """Every row against every pivot, in blocks of a chunk of rows and a batch of pivots."""
        from pyspark.sql.window import Window

        n = pivots.withColumn("batch", F.floor((F.row_number().over(Window.partitionBy("grp", "chunk").orderBy("rep")) - 1) / width).cast("int"))
        n = n.withColumn("batch", F.concat_ws("-", F.col("chunk"), F.col("batch")))
        batches = n.select("grp", "batch").distinct()
        left = rows.join(batches, "grp").select("grp", "chunk", "batch", "rep", "items").toDF("grp", "chunk", "batch", "rep", "items")
        right = n.select("grp", F.explode(F.sequence(F.lit(0), F.col("n_chunks") - 1)).alias("chunk"), "batch", "rep", "items").toDF("grp", "chunk", "batch", "rep", "items")
        keys = ["grp", "chunk", "batch"]
        return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(_against(percent), "a long, b long")

    from pyspark.sql.window import Window

    some = rows.withColumn("k", F.row_number().over(Window.partitionBy("grp", "chunk").orderBy(F.xxhash64("rep", F.lit(3)))))
    some = some.filter(F.col("k") * F.col("n_chunks") <= F.greatest(F.lit(n_pivots), F.col("n_chunks"))).drop("k")
    links = staged(compared(some, n_pivots), "links")
    first = staged(components(links, "a", "b"), "first")
    where = rows.select("grp", "rep").join(first, F.col("rep") == F.col("node"), "left").select("grp", "rep", F.coalesce("component", "rep").alias("component"))
    count = where.groupBy("grp", "component").count()
    main = count.groupBy("grp").agg(F.max_by("component", F.struct("count", "component")).alias("main"))
    rest = where.join(main, "grp").filter("component <> main").select("rep")
    return links.unionByName(compared(rows.join(rest, "rep", "left_semi"), max(n_pivots, 256)))


def near_duplicates(
    docs: DataFrame, shingle: int = 5, percent: int = 80, bands: int = 32, rows: int = 4, bucket_bytes: int = 2 << 20, group_shingles: int = 4_000_000, group_work: int = 2_000_000_000, n_pivots: int = 64
) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row for each row of docs."""
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    texts, n = buckets(texts, bucket_bytes)
    drawn = staged(texts.mapInArrow(_sketch(shingle, bands, rows), "doc_id long, n_shingles long, digest binary, bands binary"), "sketches")
    classes = drawn.filter("doc_id is not null and digest is not null").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.any_value("bands").alias("bands"))
    classes = staged(classes, "classes")
    links = classes.select("rep", "bands").mapInArrow(_bands_of(n), "bucket int, a binary, b binary").groupBy("bucket").applyInArrow(_meet, "a long, b long")
    grouped = components(links, "a", "b").select(F.col("node").alias("rep"), F.col("component").alias("grp"))
    # a doc_id that repeats may stand for several classes, hence the digest
    members = classes.select("rep", "digest").join(grouped, "rep")
    members = texts.join(members, texts["doc_id"] == members["rep"]).select("rep", "grp", "digest", "text")
    members = staged(members.mapInArrow(_with_items(shingle), "rep long, grp long, items binary, n_items long"), "members")
    weight = members.groupBy("grp").agg(F.sum("n_items").alias("weight"), F.count(F.lit(1)).alias("rows"))
    # too large for a task's memory, or too much work for one where nothing is similar and every row meets every other
    heavy = staged(weight.filter((F.col("weight") > group_shingles) | (F.col("rows") * F.col("weight") > group_work)).select("grp"), "heavy")
    solved = members.join(heavy, "grp", "left_anti").groupBy("grp").applyInArrow(_solve(percent), "a long, b long")
    solved = solved.select(F.col("a").alias("rep"), F.col("b").alias("component"))
    if not heavy.isEmpty():
        spans = components(_large(members.join(heavy, "grp", "left_semi"), percent, group_shingles, n_pivots), "a", "b")
        solved = solved.unionByName(spans.select(F.col("node").alias("rep"), "component"))
    solved = solved.groupBy("rep").agg(F.min("component").alias("component"))
    where = classes.select("digest", "rep").join(solved, "rep", "left").select("digest", F.coalesce("component", "rep").alias("component"))
    out = drawn.select("doc_id", "n_shingles", "digest").join(where, "digest", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def brute_force(rows: list[tuple[int, str | None]], shingle: int, percent: int) -> dict[int, tuple[int, int]]:
    """The definition on a small input with distinct ids: {doc_id: (n_shingles, component_id)}."""
    made = {}
    for d, text in rows:
        w = [bytes(x + 32 if 65 <= x <= 90 else x for x in y) for y in (text or "").encode().split()]
        made[d] = {tuple(w[i : i + shingle]) for i in range(len(w) - shingle + 1)} if len(w) >= shingle else ({tuple(w)} if w else set())
    ids = sorted(made)
    comp = {d: d for d in ids}

    def root(x: int) -> int:
        while comp[x] != x:
            x = comp[x]
        return x

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(made[a] & made[b])
            if both and 100 * both >= percent * len(made[a] | made[b]):
                x, y = root(a), root(b)
                comp[max(x, y)] = min(x, y)
    return {d: (len(made[d]), root(d)) for d in ids}
