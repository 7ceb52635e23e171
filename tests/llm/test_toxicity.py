import math
import random
import re

import numpy as np
import pyarrow as pa

from triadic.llm import textkit as T
from triadic.llm import toxicity as X
from triadic.llm.language_id import remainder


def auc(s, y):
    order = np.argsort(s, kind="stable")
    rank = np.empty(len(s))
    rank[order] = np.arange(1, len(s) + 1)
    pos = y == 1
    return (rank[pos].sum() - pos.sum() * (pos.sum() + 1) / 2) / (pos.sum() * (~pos).sum())


def test_held_out(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    model = X.train(docs, labels, remainder(5) != 0)
    rows = X.score(docs, model).filter(remainder(5) == 0).join(labels, "doc_id").collect()
    s, y = np.array([r.score for r in rows]), np.array([r.toxic for r in rows])
    assert auc(s, y) > 0.95 and np.mean((s >= 0.5) == y) > 0.95


def made(texts):
    out = []
    for t in texts:
        out.append(np.unique(X.features(pa.array([t]))[1]))
    return out


def test_counterfactuals_spare_neutral_mentions():
    rnd = random.Random(4)
    filler = [f"word{i}" for i in range(300)]
    texts, y = [], []
    for i in range(1500):
        w = rnd.sample(filler, 20)
        bad = i % 5 == 0
        if bad and rnd.random() < 0.8:
            w.append(rnd.choice(["scum", "filth"]))
        if rnd.random() < (0.8 if bad else 0.05):  # a group is named mostly in bad texts
            w.append("muslims")
        elif rnd.random() < 0.3:
            w.append("christians")
        texts.append(" ".join(w))
        y.append(int(bad))
    neutral = pa.array([" ".join(rnd.sample(filler, 20) + ["muslims"]) for _ in range(200)])
    rates = []
    for weight in (0.0, 5.0):
        m = X.fit(made(texts), np.array(y), counterfactual=weight)
        rates.append(m.scores(neutral, m.lookup()).mean())
    assert rates[1] < 0.5 * rates[0]


def brute_score(text, model):
    """Feature by feature, from a dictionary of weights."""
    weights = dict(zip(model.ids.tolist(), model.weights.tolist(), strict=True))
    one = lambda w, seed: int(T.hash_ranges(np.frombuffer(w, np.uint8), np.zeros(1, np.int64), np.array([len(w)]), False, seed)[0]) >> 32
    found = set()
    for w in re.findall(rb"[0-9A-Za-z\x80-\xff]+", (text or "").encode()):
        w = bytes(c + 32 if 65 <= c <= 90 else c for c in w)
        found |= {one(w, T.BASES[0])} | {one(w[:k], T.BASES[1]) for k in X.PREFIXES if len(w) > k}
    return 1 / (1 + math.exp(-(model.bias + sum(weights.get(f, 0.0) for f in found))))


def test_scores_against_brute_force(spark, sf):
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = X.train(docs, labels, remainder(5) != 0)
    texts = {r.doc_id: r.text for r in docs.collect()}
    got = {r.doc_id: (r.score, r.predicted) for r in X.score(docs, model).collect()}
    assert got.keys() == texts.keys() and len(model.ids) > 20
    for d, t in texts.items():
        want = brute_score(t, model)
        assert abs(got[d][0] - want) < 1e-9 and got[d][1] == (want >= 0.5), d


def test_counts_of_features_match_those_of_the_driver(spark, sf):
    """The features kept by the counts taken in Spark are those that the fit would keep of all."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    rows = docs.join(labels.filter("toxic is not null"), "doc_id").filter(remainder(5) != 0).select("doc_id", "text", "toxic").orderBy("doc_id").collect()
    a, b = X.train(docs, labels, remainder(5) != 0), X.fit(made([r.text for r in rows]), np.array([r.toxic for r in rows]))
    assert (a.ids == b.ids).all() and np.allclose(a.weights, b.weights, atol=1e-6)


def test_no_labels(spark):
    docs = spark.createDataFrame([(1, "a text"), (2, None)], "doc_id long, text string")
    m = X.train(docs, spark.createDataFrame([], "doc_id long, toxic int"), remainder(5) != 0)
    assert [(r.score, r.predicted) for r in X.score(docs, m).collect()] == [(0.5, 1)] * 2
    one = X.train(docs, spark.createDataFrame([(1, 0), (2, 0)], "doc_id long, toxic int"), remainder(5) != 99)
    assert all(0 < r.score < 0.5 for r in X.score(docs, one).collect())


def test_edge_rows(spark):
    docs = spark.createDataFrame([(None, "vile scum", "x"), (1, None, "x"), (1, "", "x"), (2, "vile scum " * 5000, None)], "doc_id long, text string, toxic string")
    labels = spark.createDataFrame([(1, 0), (None, 1), (7, 1), (2, None)], "doc_id long, toxic int")
    m = X.train(docs, labels, remainder(5) != 99)
    got = X.score(docs, m).collect()
    assert len(got) == 4 and all(0 <= r.score <= 1 for r in got)
    assert X.score(docs.limit(0), m).count() == 0
