import random

import numpy as np

from triadic.llm import minhash as M


def got(df):
    return {r.doc_id: (r.n_shingles, r.component_id) for r in df.collect()}


def test_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    assert got(M.near_duplicates(docs, 3, 85, rows=5)) == M.brute_force(rows, 3, 85)
    assert got(M.near_duplicates(docs)) == M.brute_force(rows, 5, 80)


def family(seed, n=120, words=80):
    rnd = random.Random(seed)
    base = [f"w{rnd.randrange(10**6)}" for _ in range(words)]
    rows = []
    for i in range(n):
        w = list(base)
        for _ in range(rnd.randrange(0, 6)):
            w[rnd.randrange(words)] = f"z{rnd.randrange(10**6)}"
        rows.append((seed * 1000 + i, " ".join(w).upper() if i % 3 else " \n".join(w)))
    return rows


def test_families_in_one_task_and_dealt(spark):
    rows = family(1) + family(2) + [(9000 + i, "solo %d text" % i) for i in range(20)] + [(9100, "a"), (9101, "A"), (9102, "a b"), (9103, ""), (9104, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    want = M.brute_force(rows, 3, 85)
    assert len({c for _, c in want.values()}) > 25
    assert got(M.near_duplicates(docs, 3, 85, rows=5)) == want
    assert got(M.near_duplicates(docs, 3, 85, rows=5, group_shingles=1500, n_pivots=4)) == want


def test_sketch_fills_and_estimates():
    rnd = np.random.default_rng(1)
    a = np.unique(rnd.integers(0, 2**63, 1000).astype(np.uint64))
    b = np.concatenate([a[:800], rnd.integers(0, 2**63, 200).astype(np.uint64)])
    s = M.sketches([a, b, a[:1], a[:2]], 256)
    assert (s != M._FULL).all()
    assert abs((s[0] == s[1]).mean() - 800 / 1200) < 0.12


def test_edge_rows(spark):
    rows = [(None, "x y z w", 1), (4, "x y z w", 2), (4, "x y z w", 2), (7, "X y z w", None), (8, None, 1)]
    df = M.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string, component long"), 3, 85)
    assert sorted(((r.doc_id or -1), r.component_id, r.kept) for r in df.collect()) == [(-1, None, True), (4, 4, True), (4, 4, True), (7, 4, False), (8, 8, True)]
    assert M.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0
