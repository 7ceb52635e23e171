"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads a window of bytes from both ends; at each byte the two hidden states give a distribution over the
languages (a label for every position), and a document's probabilities are the mean of its positions'. Training is plain numpy: backpropagation through time over windows, with Adam. Long texts are
read as consecutive windows, each from a zero state, so that memory and the depth of the recurrence are bounded while
every byte of every text is read and labelled.

A byte's input vector holds the bias and the input weights of its class; bytes of ASCII digits, controls and punctuation
keep their own. Nothing but the text enters a prediction.

Training sample (a documented bound, the same at every size): at most ``per_language`` labelled documents of each language,
those with the smallest hash of doc_id (then of the text; rows equal in both are one document), and of each at most ``windows`` windows, drawn
from its whole text. A language is any non-null label; all are learned, however many. The windows are cut where the texts are, so the driver
holds at most ``per_language`` x ``windows`` x ``window`` bytes for each language, however long the texts.

Defined cases: a text that is null or has no letter is ``und`` with score 0; without any labelled text every document is. Null and
repeated doc_ids are rows of their own; extra columns are ignored; the label column is read in training only.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import textkit as T
from .staging import carried, named

_LETTER = regex.compile(r"\p{L}")
UNKNOWN = "und"
SALTS = 64


def _sigmoid(x: np.ndarray) -> np.ndarray:
    np.negative(x, out=x)
    np.exp(np.minimum(x, 60, out=x), out=x)
    x += 1
    return np.reciprocal(x, out=x)


@dataclass
class Direction:
    """A gated recurrent unit: emb holds the three gates' inputs for each byte (update, reset, candidate)."""

    emb: np.ndarray  # 257 x 3h; row 256 is padding
    gates: np.ndarray  # h x 2h
    cand: np.ndarray  # h x h

    def states(self, x: np.ndarray, keep: bool = False) -> tuple[np.ndarray, list]:
        """x: steps x batch of byte numbers -> steps x batch x h; with keep, what the backward pass needs."""
        steps, batch = x.shape
        h = self.cand.shape[0]
        out, trace = np.empty((steps, batch, h), np.float32), []
        s = np.zeros((batch, h), np.float32)
        for t in range(steps):
            e = self.emb[x[t]]
            g = s @ self.gates
            g += e[:, : 2 * h]
            g = _sigmoid(g)
            z, r = g[:, :h], g[:, h:]
            rs = r * s
            c = rs @ self.cand
            c += e[:, 2 * h :]
            np.tanh(c, out=c)
            new = s - c
            new *= z
            new += c
            if keep:
                trace.append((s, z, r, rs, c))
            out[t] = s = new
        return out, trace

    def gradients(self, x: np.ndarray, trace: list, d_out: np.ndarray) -> Direction:
        """Backpropagation through time of d_out (steps x batch x h)."""
        g = Direction(np.zeros_like(self.emb), np.zeros_like(self.gates), np.zeros_like(self.cand))
        carry = np.zeros_like(d_out[0])
        for t in range(len(trace) - 1, -1, -1):
            s, z, r, rs, c = trace[t]
            d = d_out[t] + carry
            dc = d * (1 - z) * (1 - c * c)
            dz = d * (s - c) * z * (1 - z)
            drs = dc @ self.cand.T
            dr = drs * s * r * (1 - r)
            both = np.concatenate([dz, dr], 1)
            carry = d * z + drs * r + both @ self.gates.T
            g.gates += s.T @ both
            g.cand += rs.T @ dc
            np.add.at(g.emb, x[t], np.concatenate([both, dc], 1))
        return g


@dataclass
class Network:
    languages: list[str]
    forth: Direction
    back: Direction
    out: np.ndarray  # (2h + 1) x languages
    window: int

    def params(self) -> list[np.ndarray]:
        return [self.forth.emb, self.forth.gates, self.forth.cand, self.back.emb, self.back.gates, self.back.cand, self.out]

    @classmethod
    def fresh(cls, languages: list[str], hidden: int, window: int, rnd: np.random.Generator) -> Network:
        def one() -> Direction:
            w = lambda a, b, s: (rnd.standard_normal((a, b)) * s).astype(np.float32)
            emb = w(257, 3 * hidden, 0.5)
            emb[256] = 0
            emb[256, :hidden] = 50  # padding keeps the state
            return Direction(emb, w(hidden, 2 * hidden, hidden**-0.5), w(hidden, hidden, hidden**-0.5))

        return cls(languages, one(), one(), np.zeros((2 * hidden + 1, len(languages)), np.float32), window)

    def labels(self, x: np.ndarray) -> np.ndarray:
        """Probabilities of each position: steps x batch x languages."""
        a, _ = self.forth.states(x)
        b, _ = self.back.states(x[::-1])
        h = a.shape[2]
        z = a @ self.out[:h]
        z += b[::-1] @ self.out[h : 2 * h]
        z += self.out[2 * h]
        z -= z.max(axis=2, keepdims=True)
        np.exp(z, out=z)
        z /= z.sum(axis=2, keepdims=True)
        return z

    def step(self, x: np.ndarray, y: np.ndarray) -> tuple[float, list[np.ndarray]]:
        """Mean loss over real positions and its gradients."""
        a, ta = self.forth.states(x, True)
        b, tb = self.back.states(x[::-1], True)
        b = b[::-1]
        h = a.shape[2]
        feats = np.concatenate([a, b, np.ones((*a.shape[:2], 1), np.float32)], 2)
        z = feats @ self.out
        z -= z.max(axis=2, keepdims=True)
        p = np.exp(z)
        p /= p.sum(axis=2, keepdims=True)
        real = (x != 256).astype(np.float32)
        n = max(1.0, float(real.sum()))
        picked = np.take_along_axis(p, np.broadcast_to(y[None, :, None], (*x.shape, 1)), 2)[:, :, 0]
        loss = float(-(np.log(picked + 1e-9) * real).sum() / n)
        d = p
        d[:, np.arange(len(y)), y] -= 1
        d *= (real / n)[:, :, None]
        d_out = feats.reshape(-1, 2 * h + 1).T @ d.reshape(-1, d.shape[2])
        df = d @ self.out.T
        ga = self.forth.gradients(x, ta, df[:, :, :h])
        gb = self.back.gradients(x[::-1], tb, df[::-1, :, h : 2 * h])
        return loss, [ga.emb, ga.gates, ga.cand, gb.emb, gb.gates, gb.cand, d_out]

    def document_scores(self, texts: list[bytes], batch: int = 1024) -> np.ndarray:
        """Pooled probabilities of non-empty texts: each text's windows go through the network, however many."""
        w = self.window
        size = np.array([len(t) for t in texts])
        n_win = -(-size // w)
        raw = np.frombuffer(b"".join(texts), np.uint8).astype(np.int16)  # 256 is padding
        begin = np.append(0, np.cumsum(size))[:-1]
        owner = np.repeat(np.arange(len(texts)), n_win)
        first = np.append(0, np.cumsum(n_win))[:-1]
        start = begin[owner] + (np.arange(len(owner)) - first[owner]) * w
        length = np.minimum(w, begin[owner] + size[owner] - start)
        total = np.zeros((len(texts), len(self.languages)))
        order = np.argsort(-length, kind="stable")  # short windows meet short ones: little padding
        for i in range(0, len(order), batch):
            pick = order[i : i + batch]
            steps = int(length[pick[0]])
            at = start[pick][None, :] + np.arange(steps)[:, None]
            real = np.arange(steps)[:, None] < length[pick][None, :]
            x = np.where(real, raw[np.minimum(at, len(raw) - 1)], 256)
            lab = self.labels(x)
            lab[~real] = 0
            np.add.at(total, owner[pick], lab.sum(axis=0, dtype=np.float64))
        return total / size[:, None]


def drawn(text: bytes, window: int, windows: int) -> list[bytes]:
    """At most so many of a text's windows, the same ones each time."""
    n = -(-len(text) // window)
    some = range(n) if n <= windows else np.sort(np.random.default_rng(zlib.crc32(text)).choice(n, windows, replace=False)).tolist()
    return [text[k * window : (k + 1) * window] for k in some]


def fit(samples: list[tuple[bytes, str]], hidden: int = 12, window: int = 64, steps: int = 260, batch: int = 256, windows: int = 8, seed: int = 5, rate: float = 0.02) -> Network | None:
    """Train on (text, language) pairs: Adam over batches of windows drawn evenly from the languages."""
    samples = [s for s in samples if s[0]]
    languages = sorted({y for _, y in samples})
    if not languages:
        return None
    rnd = np.random.default_rng(seed)
    rows, ys = [], []
    for text, y in sorted(samples):
        for cut in drawn(text, window, windows):
            piece = np.frombuffer(cut, np.uint8).astype(np.int64)
            rows.append(np.append(piece, np.full(window - len(piece), 256)))
            ys.append(languages.index(y))
    x, y = np.array(rows).T, np.array(ys)
    by = [np.flatnonzero(y == k) for k in range(len(languages))]
    net = Network.fresh(languages, hidden, window, rnd)
    if len(languages) == 1:
        return net
    params = net.params()
    m, v = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    for i in range(1, steps + 1):
        pick = np.concatenate([rnd.choice(b, max(1, batch // len(by))) for b in by])
        _, grads = net.step(x[:, pick], y[pick])
        norm = np.sqrt(sum(float((g * g).sum()) for g in grads))
        scale, lr = min(1.0, 1.0 / (norm + 1e-9)), rate * (0.5 + 0.5 * np.cos(np.pi * i / steps)) + 1e-4
        for p, g, a, b in zip(params, grads, m, v, strict=True):
            g = g * scale
            a += 0.1 * (g - a)
            b += 0.005 * (g * g - b)
            p -= lr * (a / (1 - 0.9**i)) / (np.sqrt(b / (1 - 0.995**i)) + 1e-6)
    return net


def train(docs: DataFrame, learn: Column, per_language: int = 250, window: int = 64, windows: int = 8, **options) -> Network | None:
    """Fit on a bounded sample of each language's labelled rows that ``learn`` admits."""
    from pyspark.sql.window import Window

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"), learn.alias("learn"))
    rows = rows.filter(F.col("learn") & F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}")).withColumn("tie", F.xxhash64("text"))
    h = F.xxhash64("doc_id", F.lit(17))
    # ids first: the windows (whose limit is pushed below their exchange) never hold texts, and copies take one place; a language's ids are
    # picked in SALTS parts before they meet, so no task holds those of a frequent one
    ids = rows.select("doc_id", "lang", "tie").distinct().withColumn("salt", F.pmod(F.xxhash64("doc_id", "tie", F.lit(19)), F.lit(SALTS)))
    for part in (["lang", "salt"], ["lang"]):
        ids = ids.withColumn("k", F.row_number().over(Window.partitionBy(*part).orderBy(h, "doc_id", "tie"))).filter(F.col("k") <= per_language)
    ids = ids.select(F.col("doc_id").alias("id"), F.col("lang").alias("of"), F.col("tie").alias("same"))
    picked = rows.join(F.broadcast(ids), F.col("doc_id").eqNullSafe(F.col("id")) & (F.col("lang") == F.col("of")) & (F.col("tie") == F.col("same")))
    schema = pa.schema([("doc_id", pa.int64()), ("lang", pa.string()), ("tie", pa.int64()), ("number", pa.int32()), ("piece", pa.binary())])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "text"):
            pieces = [drawn(x.encode("utf-8", "replace"), window, windows) for x in part.column("text").to_pylist()]
            row = np.repeat(np.arange(len(pieces)), [len(x) for x in pieces])
            same = part.select(["doc_id", "lang", "tie"]).take(pa.array(row))
            yield pa.RecordBatch.from_arrays([*same.columns, pa.array([i for x in pieces for i in range(len(x))], pa.int32()), pa.array([y for x in pieces for y in x], pa.binary())], schema=schema)

    got = picked.select("doc_id", "lang", "tie", "text").mapInArrow(cut, "doc_id long, lang string, tie long, number int, piece binary").distinct()
    return fit([(bytes(r.piece), r.lang) for r in got.select("piece", "lang").collect()], window=window, windows=windows, **options)


def predict(docs: DataFrame, net: Network | None, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, lang_pred, score, lang_probs (a probability for each learned language) and the columns to carry, one row
    for each row of docs."""
    more, ddl, fields = carried(docs, carry)
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64()), ("lang_probs", pa.list_(pa.float64())), *fields])
    model = docs.sparkSession.sparkContext.broadcast(net)  # some tens of kilobytes, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in T.slices(batches, "text", 1 << 20):
            texts = [x or "" for x in part.column("text").to_pylist()]
            live = [i for i, x in enumerate(texts) if _LETTER.search(x)] if model.value is not None else []
            pred: list[str] = [UNKNOWN] * len(texts)
            score, probs = np.zeros(len(texts)), [None] * len(texts)
            if live:
                p = model.value.document_scores([texts[i].encode("utf-8", "replace") for i in live])
                best = p.argmax(axis=1)
                for k, i in enumerate(live):
                    pred[i], score[i], probs[i] = model.value.languages[best[k]], min(1.0, p[k, best[k]]), p[k].tolist()
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(pred), pa.array(score), pa.array(probs, pa.list_(pa.float64())), *(part.column(c).cast(t) for c, t in fields)], schema=schema)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *more)
    return named(rows.mapInArrow(run, "doc_id long, lang_pred string, score double, lang_probs array<double>" + ddl), carry)


def remainder(mod: int) -> Column:
    """crc32 of doc_id as text, modulo mod."""
    return F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(mod))
