"""Graphs whose wedges are too many for rows, and groups too large for a task."""

import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from triadic.operators import baselines, clustering, kernels, lists, measures, motifs, parts, pivot
from triadic.operators.graph import Graph, normalise
from triadic.sources import tables, workloads


@pytest.fixture(scope="module")
def hub(spark):
    """A node of degree 20,100 with 201,994,950 pairs of neighbours, of which one is tied."""
    extra = spark.createDataFrame([(1, 2)], "u long, v long")
    return Graph(tables.star(spark, 20_100).unionByName(extra)).staged()


@pytest.fixture(scope="module")
def dense(spark):
    return Graph(tables.random_graph(spark, 80, 0.3, 3)).staged()


def test_full_pivot_over_a_hub(hub):
    assert measures.wedge_count(hub, "full").first()["wedges"] > pivot.MAX_FULL_WEDGES
    assert pivot.count_full_pivot(hub).first()["triangles"] == 1


@pytest.mark.parametrize("both", [False, True])
def test_lists_in_one_wave_or_many(spark, dense, both):
    want = pivot.count_triangles(dense).first()["triangles"]
    for wave_bytes in (1, 1 << 28):  # 1: a wave sends what the edges take
        assert lists.count_by_lists(dense, both, wave_bytes).first()["triangles"] == want
    far = normalise(dense.edges.select((F.col("u") * (1 << 56) - (1 << 61)).alias("src"), (F.col("v") * (1 << 56) - (1 << 61)).alias("dst")))
    assert lists.count_by_lists(Graph(far), both).first()["triangles"] == want
    assert lists.count_by_lists(Graph(dense.edges.limit(0)), both).first()["triangles"] == 0


def test_open_pairs_of_a_hub(hub, dense):
    assert {r.pivot: r.open for r in pivot.open_counts(hub).collect()} == {0: 20_100 * 20_099 // 2 - 1}
    rows = {r.pivot: r["count"] for r in pivot.open_wedges(dense).groupBy("pivot").count().collect()}
    assert {r.pivot: r.open for r in pivot.open_counts(dense).collect()} == rows


def test_brute_force_builds_no_wedge_rows(hub, dense):
    for f in (baselines.count_bruteforce, baselines.count_id_order, lambda g: baselines.count_id_order(g, "hash"), lambda g: baselines.count_id_order(g, "degree")):
        t = f(dense)
        assert t.first()["triangles"] == pivot.count_triangles(dense).first()["triangles"]
        assert "Join" not in t._jdf.queryExecution().toString()
    assert baselines.count_bruteforce(hub).first()["triangles"] == 1


def test_common_neighbours_of_a_hub(spark, hub, monkeypatch):
    assert motifs.count_k23(hub).first()["count"] == 0
    g = Graph(tables.bipartite(spark, 2, 1_000)).staged()
    monkeypatch.setattr(motifs, "WAVE_BYTES", 1)  # several waves
    assert motifs.count_k23(g).first()["count"] == 1_000 * 999 * 998 // 6
    assert motifs.count_k23(Graph(g.edges.limit(0))).first()["count"] == 0


def test_loop_join_works_in_blocks(spark, tmp_path):
    rng = np.random.default_rng(1)
    rows = [(i, x.tolist()) for i, x in enumerate(rng.normal(size=(300, 8)))] + [(300, [0.0] * 8), (301, None)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"file://{tmp_path}/embeddings.parquet")
    key = lambda df: sorted((r.src, r.dst, r.cosine) for r in df.collect())
    loop = workloads.similar_by_loop(spark, f"file://{tmp_path}", block=64)
    assert "NestedLoop" in loop._jdf.queryExecution().toString() and key(loop) == key(workloads.similar(spark, f"file://{tmp_path}")) != []


def peak(f) -> int:
    tracemalloc.start()
    try:
        f()
        return tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()


def test_bits_of_a_large_sparse_subgraph():
    """A ring of 30,000 nodes with chords to the next but one: a square of bytes would take 900 MB."""
    i = np.arange(30_000)
    u, v = np.concatenate([i, i]), np.concatenate([(i + 1) % 30_000, (i + 2) % 30_000])
    assert peak(lambda: kernels.bitset(u, v)) < 100 << 20
    assert len(kernels.bitset(u, v)[0]) == 30_000


def test_bits_in_blocks_of_columns(monkeypatch):
    u, v = np.triu_indices(40, 1)
    monkeypatch.setattr(kernels, "COLUMNS", 7)
    t = {tuple(sorted(x)) for x in zip(*map(np.ndarray.tolist, kernels.bitset(u, v)), strict=True)}
    assert len(t) == len(kernels.bitset(u, v)[0]) == 9_880


@pytest.mark.parametrize("motif", ["c4", "k23", "wedge"])
def test_occurrences_come_in_blocks(motif):
    """4,000 nodes of degree 74: 10.8 million wedges, of 24 bytes each."""
    i = np.arange(4_000)
    u, v = np.repeat(i, 37), np.concatenate([(x + 1 + np.arange(37)) % 4_000 for x in i])
    blocks = motifs.occurrences(motif, u, v)
    assert peak(lambda: [next(blocks) for _ in range(3)]) < 200 << 20


def test_waves_take_more_parts_where_a_triple_would_be_too_large(dense, monkeypatch):
    want = {r.id: r.triangles for r in pivot.local_triangles(dense).collect()}
    seen = []
    monkeypatch.setattr(parts, "triangle_kernel", lambda rho, k, f=parts.triangle_kernel: seen.append(rho) or f(rho, k, max_group=150))
    got = {r.id: r.triangles for r in parts.local_part_waves(dense, 6, 4, most=150).collect()}
    assert got == want and len(seen) > 4 and min(seen) > 6


def test_coefficients_by_lists(spark, dense):
    g = Graph(dense.edges, spark.range(85).toDF("id"))
    rows = lambda m: sorted(map(tuple, clustering.clustering(g, m).collect()))
    assert rows("lists") == rows("intersect")


def shuffled(spark) -> int:
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    return sc.statusStore().executorList(True).head().totalShuffleWrite()


def test_sql_kernel_gives_the_shorter_list(spark):
    """600 nodes of 60 neighbours among 120, and a hub of all: 1.1 million wedges, but the lists of the 120 hold the hub alone."""
    pairs = [(x, 1_000 + (7 * x + k) % 120) for x in range(600) for k in range(60)]
    g = Graph.of(spark.createDataFrame(pairs + [(x, 5_000) for x in [*range(600), *range(1_000, 1_120)]], "src long, dst long")).staged()
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # as for large graphs
    try:
        before = shuffled(spark)
        got = {r.id: r.triangles for r in parts.local_part_triples(g, 6, kernel="sql").collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
    assert got == {**dict.fromkeys(range(600), 60), **dict.fromkeys(range(1_000, 1_120), 300), 5_000: 36_000}
    assert shuffled(spark) - before < 12 << 20


def test_sql_kernel_in_waves(dense, monkeypatch):
    want = {r.id: r.triangles for r in pivot.local_triangles(dense).collect()}
    seen = []
    monkeypatch.setattr(parts, "WAVE_ROWS", 1)
    monkeypatch.setattr(parts, "_wave_sql", lambda *a, f=parts._wave_sql: seen.append(a[2]) or f(*a))
    for options in ({}, {"hash": "xx64", "seed": 3}, {"assign": "balanced"}):
        seen.clear()
        assert {r.id: r.triangles for r in parts.local_part_triples(dense, 4, kernel="sql", **options).collect()} == want
        assert len(seen) > 1 and sum(map(len, seen)) == len({t for w in seen for t in w}) == 4
