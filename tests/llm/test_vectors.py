import math
import random

import numpy as np
from pyspark.sql import functions as F

from triadic.llm import hnsw as H
from triadic.llm import maxscore as M


def brute(rows, every, k, turn=lambda x: x):
    """{query_id: [(vec_id, score)]} by full comparison; rows: (vec_id, list)."""
    v = {i: np.array(turn(np.array(x, float))) for i, x in rows}
    out = {}
    for q in (i for i in v if i % every == 0):
        s = sorted(((-float(v[q] @ v[i]), i) for i in v if i != q))[:k]
        out[q] = [(i, -x) for x, i in s]
    return out


def collected(df):
    out = {}
    for r in df.orderBy("query_id", "rank").collect():
        out.setdefault(r.query_id, []).append((r.vec_id, r.score))
    return out


def test_recall_on_table(spark, sf):
    t = spark.read.parquet(f"{sf}/embeddings.parquet")
    got = collected(H.nearest(t, F.col("vec_id") % 20 == 0, shard_rows=128))
    want = brute([(r.vec_id, r.embedding) for r in t.collect()], 20, 20)
    assert got.keys() == want.keys()
    hit = [len({i for i, _ in got[q]} & {i for i, _ in want[q]}) / 20 for q in want]
    assert np.mean(hit) >= 0.95
    for q in got:
        assert len(got[q]) == 20 and [s for _, s in got[q]] == sorted((s for _, s in got[q]), reverse=True)


def test_recall_of_a_large_shard_with_outliers():
    """One shard of 9,000 rows in loose clusters, searched as the query searches (ef 200, k 20): the graph is what finds them. A few vectors
    a million times as long don't spoil it."""
    import pyarrow as pa

    rnd = np.random.default_rng(5)
    v = rnd.standard_normal((60, 48))[rnd.integers(0, 60, 9000)] + 1.1 * rnd.standard_normal((9000, 48))
    v /= np.sqrt((v * v).sum(axis=1))[:, None]
    v[[17, 4000]] *= 1e6
    v[8000] *= 1e200
    table = pa.table({"shard": pa.array([0] * 9000, pa.int32()), "vec_id": np.arange(9000), "v": pa.array(v.tolist(), pa.list_(pa.float64()))})
    shard = H.Shard(H._build_shard(16, 96)(table).to_pylist()[0])
    assert len(shard.graph.x) == 8997
    q = np.arange(0, 9000, 50)
    hits = []
    for i, ids, score in shard.search(q, v[q], 20, 200):
        s = v @ v[i]
        s[i] = -np.inf
        hits.append(len(set(ids.tolist()) & set(np.argsort(-s, kind="stable")[:20].tolist())) / 20)
        assert np.allclose(score, s[ids])
    assert np.mean(hits) >= 0.9, np.mean(hits)


def test_ragged_vectors_and_repeated_ids(spark):
    rows = [(0, [1.0, 2.0]), (1, [1.0]), (2, [3.0, 1.0, 0.5, 2.0, 1.0]), (3, [0.5, 1.0, 1.0]), (4, [0.0, 0.0, 0.0, 0.0, 1.0]), (20, [1.0, 1.0, 1.0, 1.0, 4.0]), (20, [1.0, 5.0])]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    wide = {i: np.pad(np.array(x), (0, 5 - len(x))) for i, x in reversed(rows)}  # of id 20 the least vector asks
    for shard_rows in (1, 3, 100):
        near, exact = collected(H.nearest(t, F.col("vec_id") % 20 == 0, shard_rows=shard_rows)), collected(M.top_k(t, F.col("vec_id") % 20 == 0, shard_rows=shard_rows))
        for q in (0, 20):
            own = sorted((-float(wide[q] @ np.pad(np.array(x), (0, 5 - len(x)))), i) for i, x in rows if i != q)
            assert near[q] == [(i, -s) for s, i in own]
            assert exact[q] == [(i, -int(s * 64 * 64)) for s, i in own]
    none = spark.createDataFrame([(0, []), (1, [1.0]), (2, [])], "vec_id long, embedding array<double>")
    assert collected(M.top_k(none, F.col("vec_id") == 0)) == {0: [(1, 0), (2, 0)]}
    assert H.nearest(none, F.col("vec_id") == 0).count() == 0


def test_recall_on_unequal_lengths_and_copies(spark):
    rnd = np.random.default_rng(8)
    rows = [(i, (rnd.standard_normal(16) * rnd.uniform(0.2, 3)).tolist()) for i in range(1500)]
    rows += [(2000 + i, rows[7][1]) for i in range(600)] + [(3000, [0.0] * 16), (3001, None), (3002, [float("nan")] + [1.0] * 15), (3003, [None] + [1.0] * 15), (3004, [float("inf")] * 16), (3005, [])]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("score", F.lit("clash"))
    got = collected(H.nearest(t, F.col("vec_id") % 50 == 0, k=10, shard_rows=700))
    want = brute([r for r in rows if r[0] < 3000], 50, 10)
    assert got.keys() == want.keys()
    hit = [len({i for i, _ in got[q]} & {i for i, _ in want[q]}) / 10 for q in want]
    assert np.mean(hit) >= 0.93
    for q in (q for q in want if q >= 2000):  # ties among copies go to the smaller ids
        copies = [i for i, _ in got[q] if i >= 2000 or i == 7]
        assert copies == [i for i in [7, *range(2000, 2600)] if i != q][: len(copies)] and np.allclose([s for _, s in got[q]], [s for _, s in want[q]])


def test_few_and_no_rows(spark):
    t = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.5]), (None, [1.0, 1.0])], "vec_id long, embedding array<float>")
    assert collected(H.nearest(t, F.col("vec_id") % 20 == 0)) == {0: [(1, 0.5)]}
    assert collected(M.top_k(t, F.col("vec_id") % 20 == 0)) == {0: [(1, 2048)]}
    for op in (H.nearest, M.top_k):
        assert op(t.limit(0), F.col("vec_id") % 20 == 0).count() == 0
        assert op(t.filter("vec_id = 1"), F.col("vec_id") % 20 == 0).count() == 0


def test_maxscore_is_exact(spark):
    rnd = random.Random(2)
    rows = [(i, [rnd.gauss(0, 0.2) * (rnd.random() < 0.5) for _ in range(12)]) for i in range(3000)]
    rows += [(5000 + i, rows[20][1]) for i in range(100)] + [(6000, [0.0] * 12), (6001, [1e6] + [0.0] * 11), (6020, [-0.3] * 12), (6021, [1e30] * 12), (6040, None)]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = collected(M.top_k(t, F.col("vec_id") % 20 == 0, shard_rows=1000))
    v = {i: [math.floor(64 * z) for z in x] for i, x in rows if x}
    want = {q: sorted((-sum(a * b for a, b in zip(v[q], v[i], strict=True)), i) for i in v if i != q)[:20] for q in v if q % 20 == 0}
    assert got == {q: [(i, min(max(-s, -(2**63)), 2**63 - 1)) for s, i in x] for q, x in want.items()}


def test_postings_are_skipped():
    rnd = np.random.default_rng(3)
    v = np.floor(rnd.standard_normal((20000, 32)) * (0.7 ** np.arange(32)) * 64)
    p = M.Postings(np.arange(20000), v)
    ids, scores, read = p.search(v[5], 5, 10)
    s = v @ v[5]
    s[5] = -1e9
    assert scores.tolist() == sorted(s.tolist(), reverse=True)[:10] and read < 0.5 * v.size


def test_big_impacts_use_integers(spark):
    t = spark.createDataFrame([(0, [3e7, 1.0]), (1, [3e7, 2.0]), (2, [3e7 - 1, 0.0])], "vec_id long, embedding array<double>")
    got = collected(M.top_k(t, F.col("vec_id") == 0))
    a = 64 * 30_000_000
    assert got == {0: [(1, a * a + 64 * 128), (2, a * (a - 64))]}


def test_every_finite_vector_takes_part(spark):
    rnd = random.Random(4)
    rows = [(i, [rnd.gauss(0, 0.3) for _ in range(6)]) for i in range(300)]
    rows += [(300 + i, [rnd.choice((-1, 1)) * 10.0 ** rnd.choice((8, 9, 10, 30, 31, 300, 308))] + [rnd.gauss(0, 1) for _ in range(5)]) for i in range(40)]
    rows += [(340 + i, [-1e30, 1.0, 0.0, 0.0, 0.0, float(i % 3)]) for i in range(10)]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    v = {i: [math.floor(64 * z) if abs(z) < 1e300 else 64 * int(z) for z in x] for i, x in rows}
    want = {}
    for q in range(0, 350, 10):
        s = sorted((-sum(a * b for a, b in zip(v[q], v[i], strict=True)), i) for i in v if i != q)[:20]
        want[q] = [(i, min(max(-z, -(2**63)), 2**63 - 1)) for z, i in s]
    assert collected(M.top_k(t, F.col("vec_id") % 10 == 0, shard_rows=120)) == want
    low = M.top_k(t.filter("vec_id in (0, 300) or vec_id >= 340"), F.col("vec_id") == 0)
    assert low.count() == 11
