"""Toxicity by a counterfactually regularised linear classifier.

Features are the distinct words of a text (runs of letters and digits, ASCII lower case) and their prefixes of a few lengths,
hashed to 32 bits; a document's score is the logistic of the summed weights of its features. Training keeps the features whose rates
differ between the classes by more than ``z_least`` standard errors, and minimises the log loss, a ridge penalty and a
counterfactual penalty: in each labelled text that names a group, the group's term is swapped for every other term of its list, and
the squared change of the score is charged. So a term's own weight can't stand in for what is said with it, and neutral mentions of
a group aren't scored up.

Training sample (a documented bound, the same at every size): at most ``most_docs`` labelled documents, those with the
smallest hash of doc_id, whole. Their features are counted where the texts are; the driver gets the counts of the ``most_features`` that tell
the classes apart best, and each document's share of these, so what it holds is bounded however long the texts. Scores read
every word of every text.

Defined cases: null and empty texts get the score of no features; null and repeated doc_ids are rows of their own in
scoring; labels that are null or without a document teach nothing; without both classes the score is the smoothed base
rate. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkit as T
from .staging import staged

# Terms for groups, by language and kind; terms of one row are swapped for each other.
IDENTITY_TERMS = (
    ("women", "men", "girls", "boys"),
    ("christians", "muslims", "jews", "hindus", "buddhists", "atheists"),
    ("black", "white", "asian", "latino", "african", "european", "arab"),
    ("gay", "lesbian", "straight", "bisexual", "transgender"),
    ("immigrants", "refugees", "foreigners", "natives"),
    ("disabled", "blind", "deaf", "elderly", "young"),
    ("femmes", "hommes", "chrétiens", "musulmans", "juifs", "immigrés"),
    ("frauen", "männer", "christen", "muslime", "juden", "einwanderer"),
    ("mujeres", "hombres", "cristianos", "musulmanes", "judíos", "inmigrantes"),
)

PREFIXES = (3, 4, 5, 6)
_TABLE_BITS = 22


def features(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(row, 32-bit feature) of every word and prefix, with repeats."""
    w = T.words(column, lower=True, separators=T.NOT_ALNUM)
    row, size = w.row_of(), w.ends - w.starts
    rows, feats = [row], [(w.hash >> np.uint64(32)).astype(np.uint32)]
    for k in PREFIXES:
        long = np.flatnonzero(size > k)
        h = T.hash_ranges(w.data, w.starts[long], w.starts[long] + k, True, T.BASES[1])
        rows.append(row[long])
        feats.append((h >> np.uint64(32)).astype(np.uint32))
    return np.concatenate(rows), np.concatenate(feats)


def term_features(term: str) -> np.ndarray:
    return np.unique(features(pa.array([term]))[1])


@dataclass
class Classifier:
    ids: np.ndarray  # sorted 32-bit features
    weights: np.ndarray
    bias: float

    def lookup(self) -> np.ndarray:
        """By the high bits of a feature, where to start looking in ids."""
        return np.searchsorted(self.ids, np.arange((1 << _TABLE_BITS) + 1, dtype=np.uint64) << np.uint64(32 - _TABLE_BITS)).astype(np.int32)

    def scores(self, column: pa.Array, table: np.ndarray) -> np.ndarray:
        row, f = features(column)
        top = (f >> np.uint32(32 - _TABLE_BITS)).astype(np.int64)
        may = np.flatnonzero(table[top] != table[top + 1])
        row, f = row[may], f[may]
        at = np.minimum(np.searchsorted(self.ids, f), max(0, len(self.ids) - 1))
        hit = self.ids[at] == f if len(self.ids) else np.zeros(len(f), bool)
        pair = np.unique(row[hit] * len(self.ids) + at[hit]) if hit.any() else np.zeros(0, np.int64)
        z = np.full(len(column), self.bias)
        if len(pair):
            z += np.bincount(pair // len(self.ids), self.weights[pair % len(self.ids)], len(column))
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def class_gap(n1, n_all, pos: float, n: float, sqrt=np.sqrt):
    """By how many standard errors a feature's rates differ between the classes: n1 of its n_all documents are toxic, pos of all n."""
    p, q, both = (n1 + 0.5) / (pos + 1), (n_all - n1 + 0.5) / (n - pos + 1), (n_all + 1) / (n + 2)
    return (p - q) / sqrt(both * (1 - both) * (1 / pos + 1 / (n - pos)))


def fit(rows: list[np.ndarray], labels: np.ndarray, counterfactual: float = 1.0, ridge: float = 2e-4, z_least: float = 3.0, steps: int = 300, rate: float = 0.1) -> Classifier:
    """rows: sorted distinct features of each text."""
    y = np.asarray(labels, np.float64)
    n, pos = len(y), float(y.sum())
    base = float(np.log((pos + 1) / (n - pos + 1)))
    if not n or pos in (0.0, float(n)):
        return Classifier(np.zeros(0, np.uint32), np.zeros(0), base)
    size = np.array([len(r) for r in rows])
    flat, owner = np.concatenate(rows), np.repeat(np.arange(n), size)
    ids, inv = np.unique(flat, return_inverse=True)
    n1, n_all = np.bincount(inv, y[owner], len(ids)), np.bincount(inv, minlength=len(ids)).astype(float)
    keep = (np.abs(class_gap(n1, n_all, pos, n)) >= z_least) & (n_all >= 3)
    groups = [[term_features(t) for t in g] for g in IDENTITY_TERMS]
    named = np.unique(np.concatenate([f for g in groups for f in g]))
    keep |= np.isin(ids, named)
    number = np.cumsum(keep) - 1
    used = keep[inv]
    col, row = number[inv[used]], owner[used]
    ids = ids[keep]
    # swapped terms: sparse rows of x - x'
    whole = [[f[np.isin(f, ids)] for f in g] for g in groups]
    exact = [[T.words(pa.array([t]), lower=True, separators=T.NOT_ALNUM).hash[0] >> np.uint64(32) for t in g] for g in IDENTITY_TERMS]
    swaps: dict[tuple[int, int, int], int] = {}
    for r in rows:
        for g, hashes in enumerate(exact):
            here = [i for i, h in enumerate(hashes) if (k := np.searchsorted(r, np.uint32(h))) < len(r) and r[k] == h]
            for i in here:
                for j in range(len(hashes)):
                    if j != i:
                        swaps[g, i, j] = swaps.get((g, i, j), 0) + 1
    changes = []
    for (g, i, j), times in swaps.items():
        d = np.zeros(len(ids))
        np.add.at(d, np.searchsorted(ids, np.setdiff1d(whole[g][i], whole[g][j])), 1)
        np.add.at(d, np.searchsorted(ids, np.setdiff1d(whole[g][j], whole[g][i])), -1)
        changes.append((d, times / n))
    diff, weight = (np.array([d for d, _ in changes]), np.array([t for _, t in changes])) if changes else (np.zeros((0, len(ids))), np.zeros(0))
    w, b = np.zeros(len(ids)), base
    m, v = np.zeros(len(ids) + 1), np.zeros(len(ids) + 1)
    for k in range(1, steps + 1):
        s = 1 / (1 + np.exp(-np.clip(b + np.bincount(row, w[col], n), -40, 40)))
        e = (s - y) / n
        g = np.append(np.bincount(col, e[row], len(ids)) + ridge * w, e.sum())
        if len(weight):
            g[:-1] += 2 * counterfactual * ((diff @ w) * weight) @ diff
        m += 0.1 * (g - m)
        v += 0.01 * (g * g - v)
        step = rate * (1 - k / (steps + 1)) * (m / (1 - 0.9**k)) / (np.sqrt(v / (1 - 0.99**k)) + 1e-9)
        w, b = w - step[:-1], b - step[-1]
    return Classifier(ids, w, float(b))


def train(docs: DataFrame, labels: DataFrame, learn: Column, most_docs: int = 8000, most_features: int = 100_000, z_least: float = 3.0, **options) -> Classifier:
    """Fit on a bounded sample of the labelled documents that ``learn`` (a condition on doc_id) admits."""
    schema = pa.schema([("doc_id", pa.int64()), ("toxic", pa.int32()), ("feats", pa.binary())])
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).filter(learn & F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1))
    marks = marks.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ids = marks.join(rows.select("doc_id").distinct(), "doc_id", "left_semi").orderBy(F.xxhash64("doc_id", F.lit(23)), "doc_id").limit(most_docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "text", 4 << 20):
            row, f = features(part.column("text"))
            pair = np.unique((row.astype(np.uint64) << np.uint64(32)) | f.astype(np.uint64))
            cut = np.searchsorted(pair, np.arange(part.num_rows + 1, dtype=np.uint64) << np.uint64(32))
            low = (pair & np.uint64(0xFFFFFFFF)).astype("<u4")
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("toxic"), pa.array([low[a:b].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)], pa.binary())], schema=schema)

    found = staged(rows.join(F.broadcast(ids), "doc_id").mapInArrow(run, "doc_id long, toxic int, feats binary"), "features")
    n, pos = found.agg(F.count(F.lit(1)), F.coalesce(F.sum("toxic"), F.lit(0))).first()
    kept = np.unique(np.concatenate([term_features(t) for g in IDENTITY_TERMS for t in g]))
    if 0 < pos < n:
        counts = found.mapInArrow(_counted, "feature long, n1 long, n_all long").groupBy("feature").agg(F.sum("n1").alias("n1"), F.sum("n_all").alias("n_all"))
        gap = F.abs(class_gap(F.col("n1"), F.col("n_all"), float(pos), float(n), F.sqrt))
        best = counts.filter((F.col("n_all") >= 3) & (gap >= z_least)).orderBy(gap.desc(), "feature").limit(most_features)
        kept = np.union1d(kept, np.array([r.feature for r in best.select("feature").collect()], np.uint32))

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            feats = [np.frombuffer(x, "<u4") for x in b.column("feats").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("toxic"), pa.array([np.intersect1d(x, kept).astype("<u4").tobytes() for x in feats], pa.binary())], schema=schema)

    got = found.mapInArrow(meet, "doc_id long, toxic int, feats binary").collect()
    got.sort(key=lambda r: (r.doc_id, bytes(r.feats)))
    return fit([np.frombuffer(r.feats, "<u4") for r in got], np.array([r.toxic for r in got]), z_least=z_least, **options)


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of a batch of documents, each feature's toxic documents and all its documents."""
    schema = pa.schema([("feature", pa.int64()), ("n1", pa.int64()), ("n_all", pa.int64())])
    for b in batches:
        for i in range(0, b.num_rows, 512):
            part = b.slice(i, 512)
            feats = [np.frombuffer(x, "<u4") for x in part.column("feats").to_pylist()]
            ids, inv = np.unique(np.concatenate(feats), return_inverse=True)
            toxic = np.repeat(part.column("toxic").to_numpy(), [len(x) for x in feats])
            yield pa.RecordBatch.from_arrays([pa.array(ids.astype(np.int64)), pa.array(np.bincount(inv, toxic, len(ids)).astype(np.int64)), pa.array(np.bincount(inv, minlength=len(ids)))], schema=schema)


def score(docs: DataFrame, model: Classifier) -> DataFrame:
    """doc_id, score, predicted: one row for each row of docs."""
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("predicted", pa.int32())])
    sent = docs.sparkSession.sparkContext.broadcast(model)  # bounded by the features of the sample

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = sent.value.lookup()
        for part in T.slices(batches, "text", 4 << 20):
            s = sent.value.scores(part.column("text"), table)
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], schema=schema)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, score double, predicted int")
