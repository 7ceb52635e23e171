"""Hand-made graphs, the paper's identities and bounds, and agreement of all exact methods."""

from itertools import combinations
from math import comb

import numpy as np
import pytest
from pyspark.sql import functions as F

from triadic.operators import baselines, clustering, kernels, measures, motifs, parts, pivot, ranges
from triadic.operators.graph import Graph, adjacency, degrees, encode_ids, normalise, profile, rank_edges, symmetrise
from triadic.plans import planner
from triadic.sources import tables

K4 = list(combinations(range(4), 2))
CASES = {
    "empty": ([], 0, {}),
    "one_edge": ([(1, 2)], 0, {}),
    "dirty": ([(1, 2), (2, 1), (1, 2), (3, 3), (None, 4), (2, 3), (1, 3)], 1, {1: 1, 2: 1, 3: 1}),
    "triangle_tail": ([(1, 2), (2, 3), (1, 3), (3, 4)], 1, {1: 1, 2: 1, 3: 1}),
    "k4": (K4, 4, dict.fromkeys(range(4), 3)),
    "star": ([(0, i) for i in range(1, 9)], 0, {}),
    "path": ([(i, i + 1) for i in range(9)], 0, {}),
    "bowtie": ([(0, 1), (1, 2), (0, 2), (2, 3), (3, 4), (2, 4)], 2, {0: 1, 1: 1, 2: 2, 3: 1, 4: 1}),
    "two_components": ([*K4, (7, 8), (8, 9), (7, 9)], 5, {**dict.fromkeys(range(4), 3), 7: 1, 8: 1, 9: 1}),
    "k23": ([(a, b) for a in (0, 1) for b in (2, 3, 4)], 0, {}),
    "negative_ids": ([(-1, -2), (-2, -3), (-1, -3)], 1, {-1: 1, -2: 1, -3: 1}),
}


def graph(spark, rows, nodes=None):
    return Graph.of(spark.createDataFrame(rows, "src long, dst long"), nodes=nodes)


def local(df):
    return {r.id: r.triangles for r in df.collect()}


def one(df, c="triangles"):
    return df.first()[c]


@pytest.mark.parametrize("name", CASES)
def test_methods_on_small_graphs(spark, name):
    rows, total, want = CASES[name]
    g = graph(spark, rows)
    for how in ("join", "hash", "cogroup", "salted", "intersect"):
        t = [(r.x, r.y, r.z) for r in pivot.triangles(g, how).collect()]
        assert len(t) == total == len({tuple(sorted(x)) for x in t}), how
        d = {r.id: (r.degree, r.id) for r in g.degrees.collect()}
        assert all(d[x] < d[y] < d[z] for x, y, z in t)
    assert local(pivot.local_triangles(g)) == local(pivot.local_full_pivot(g)) == want
    assert one(pivot.count_full_pivot(g)) == one(baselines.count_bruteforce(g)) == total
    for rho, options in ((3, {}), (4, {"kernel": "full"}), (5, {"kernel": "sql"}), (7, {"dedupe": "first"}), (4, {"kernel": "bitset", "hash": "xx64", "seed": 3})):
        assert local(parts.local_part_triples(g, rho, **options)) == want, (rho, options)


def test_prepared_edges(spark):
    raw = spark.createDataFrame(CASES["dirty"][0], "src long, dst long")
    assert normalise(raw).count() == 3 and symmetrise(raw).count() == 6
    assert tuple(profile(raw).first()) == (3, 4, 6)
    g = Graph(normalise(raw))
    assert {r.id: r.degree for r in degrees(g.edges, spark.createDataFrame([(1,), (9,)], "id long")).collect()} == {1: 2, 9: 0}
    assert len(adjacency(g.ranked).collect()) == 2


def test_undefined_coefficients(spark):
    g = graph(spark, CASES["triangle_tail"][0], spark.createDataFrame([(i,) for i in (1, 2, 3, 4, 9)], "id long"))
    cc = {r.id: r.cc for r in clustering.clustering(g).collect()}
    assert cc == {1: 1.0, 2: 1.0, 3: 1 / 3, 4: None, 9: None}
    assert {r.id: r.cc for r in clustering.clustering(g, undefined="zero").collect()}[9] == 0.0
    assert clustering.clustering(g, undefined="drop").count() == 3
    assert {r.id: r.cc for r in clustering.clustering(g, "definition").collect()} == {r.id: r.cc for r in clustering.clustering(g, "part", rho=4).collect()} == cc
    for memory in (1 << 30, 64):
        assert {r.id: r.cc for r in clustering.clustering(g, "auto", task_memory=memory).collect()} == cc
    with pytest.raises(ValueError):
        clustering.clustering(g, "other")
    assert clustering.cc_histogram(clustering.clustering(g)).collect()[0].nodes == 1  # 0 and 1 stay out


@pytest.mark.parametrize("k", [4, 10, 32])
def test_tight_example(spark, k):
    g = Graph(tables.lollipop(spark, k))
    assert g.edges.count() == comb(k, 2) + k * k - k
    assert one(pivot.count_triangles(g, "intersect")) == comb(k, 3)
    assert one(measures.wedge_count(g, "ranked"), "wedges") == comb(k, 3) + 1
    assert measures.max_pivot_load(g).first().ok and measures.work_ratio(g).first().ratio <= 0.7072


def test_lollipop_100_in_closed_form(spark):
    g = Graph(tables.lollipop(spark, 100))
    assert one(measures.wedge_count(g, "full"), "wedges") == 495_098 and one(measures.wedge_count(g, "ranked"), "wedges") == 161_701


def test_part_example_of_rho_4(spark):
    """Parts 1, 1, 3: the triangle lies in the triples (0, 1, 3) and (1, 2, 3)."""
    ids = {r.part: r.id for r in spark.range(200).select("id", parts.node_part(F.col("id"), 4).alias("part")).collect()}
    other = spark.range(200).select("id", parts.node_part(F.col("id"), 4).alias("part")).filter(f"part = 1 and id <> {ids[1]}").first().id
    g = graph(spark, [(ids[1], other), (ids[1], ids[3]), (other, ids[3])])
    e = parts.expand(parts.with_parts(g.edges, 4), 4)
    whole = [r.key for r in e.groupBy("key").count().filter("count = 3").collect()]
    assert sorted((k // 16, k // 4 % 4, k % 4) for k in whole) == [(0, 1, 3), (1, 2, 3)]
    assert one(parts.count_part_triples(g, 4)) == 1


def test_multiplicities():
    for rho in (3, 4, 7, 31):
        for x in range(rho):
            assert parts.multiplicity_long(x, rho) == parts.multiplicity(x, x, x, rho) == sum(x in t for t in combinations(range(rho), 3))
        assert parts.multiplicity(0, 0, 1, rho) == sum({0, 1} <= set(t) for t in combinations(range(rho), 3))


def test_kernels_agree_and_match_the_trace():
    rnd = np.random.default_rng(3)
    for n, p in ((5, 0.9), (40, 0.3), (120, 0.1), (30, 1.0)):
        a = np.triu(rnd.random((n, n)) < p, 1)
        u, v = np.nonzero(a)
        s = (a | a.T).astype(np.int64)
        want = int(np.trace(s @ s @ s)) // 6
        found = [{tuple(sorted(t)) for t in zip(*map(np.ndarray.tolist, k(u * 7 - 50, v * 7 - 50)), strict=True)} for k in kernels.KERNELS.values()]
        assert all(len(f) == want for f in found) and found[0] == found[1] == found[2]
    assert all(len(k(np.zeros(0, np.int64), np.zeros(0, np.int64))[0]) == 0 for k in kernels.KERNELS.values())


def test_kernel_blocks(monkeypatch):
    u, v = np.triu_indices(40, 1)
    monkeypatch.setattr(kernels, "BLOCK", 50)
    assert len(kernels.ranked_pivot(u, v)[0]) == len(kernels.full_pivot(u, v)[0]) == comb(40, 3)


@pytest.fixture(scope="module")
def random_graph(spark):
    return Graph(tables.random_graph(spark, 60, 0.25, 5)).staged()


@pytest.mark.parametrize("rho", [3, 4, 8, 16])
def test_weighted_counts_sum_to_the_total(spark, random_graph, rho):
    g = random_graph
    want = local(pivot.local_triangles(g))
    for seed in (0, 1):
        assert local(parts.local_part_triples(g, rho, seed=seed)) == want
    assert local(parts.local_part_triples(g, rho, assign="balanced")) == want
    s = parts.part_types(g, rho).first()
    assert s.t3 + s.t2 + s.t1 == sum(want.values()) // 3
    load = measures.part_load(g, rho).first()
    p = parts.with_parts(g.edges, rho).collect()
    same = sum(r.pu == r.pv for r in p)
    assert load.total_edges == same * comb(rho - 1, 2) + (len(p) - same) * (rho - 2) and load.triples == comb(rho, 3)


def test_waves_user_kernels_and_refusals(random_graph):
    g = random_graph
    want = local(pivot.local_triangles(g))
    assert local(parts.local_part_waves(g, 6, 5)) == local(parts.local_part_triples(g, 1)) == want

    def slow(u, v):
        e = set(zip(u.tolist(), v.tolist(), strict=True))
        nodes = sorted({x for p in e for x in p})
        t = [(a, b, c) for a, b, c in combinations(nodes, 3) if (a, b) in e and (b, c) in e and (a, c) in e]
        return tuple(np.array([x[i] for x in t], np.int64) for i in range(3))

    assert local(parts.local_part_triples(g, 4, kernel=slow)) == want
    with pytest.raises(ValueError):
        parts.local_part_triples(g, 2)
    with pytest.raises(ValueError):
        pivot.local_full_pivot(g, max_wedges=10)


def test_order_ablation_and_identities(random_graph):
    g = random_graph
    total = one(pivot.count_triangles(g))
    assert one(baselines.count_id_order(g)) == one(baselines.count_id_order(g, "hash")) == one(baselines.count_sql_join(g)) == total
    assert pivot.pivot_credits(g).agg(F.sum("credits")).first()[0] == total
    assert pivot.edge_support(g).agg(F.sum("triangles")).first()[0] == 3 * total
    assert pivot.wedges(g.ranked).count() == pivot.wedges(g.ranked, "array").count() == one(measures.wedge_count(g, "ranked"), "wedges")
    assert pivot.full_wedges(g.edges).count() == one(measures.wedge_count(g, "full"), "wedges")
    assert pivot.open_wedges(g).count() == one(measures.wedge_count(g, "full"), "wedges") - 3 * total
    by_id = rank_edges(g.edges, order="id")
    assert by_id.filter("lo > hi").count() == 0


def test_motifs(spark, random_graph):
    direct = {"k4": motifs.count_k4, "c4": motifs.count_c4, "k23": motifs.count_k23, "wedge": motifs.count_wedges, "triangle": lambda g: pivot.count_triangles(g).withColumnRenamed("triangles", "count")}
    small = Graph(tables.random_graph(spark, 14, 0.5, 2))
    for name, f in direct.items():
        assert one(motifs.count_motif(small, name, 6), "count") == one(f(small), "count"), name
    k23 = graph(spark, CASES["k23"][0])
    assert one(motifs.count_k23(k23), "count") == 1 and one(motifs.count_c4(k23), "count") == 3
    assert one(motifs.count_motif(graph(spark, K4), "k4", 4), "count") == 1


def test_estimates_err_and_exact_methods_do_not(random_graph):
    g = random_graph
    exact = pivot.local_triangles(g)
    assert tuple(baselines.relative_error(parts.local_part_triples(g, 5), exact, "triangles").first())[1:] == (0.0, 0.0, 0.0)
    err = baselines.relative_error(baselines.estimate_local_minhash(g, 64), exact).first()
    assert 0 < err.mean_error < 0.6 and err.mean_error <= err.p95_error <= err.max_error
    t = baselines.estimate_total_sampled(g, 0.7).first()
    assert abs(t.estimate - one(pivot.count_triangles(g))) / one(pivot.count_triangles(g)) < 0.5


def test_string_ids(spark):
    raw = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "a"), ("c", None), ("d", "d")], "src string, dst string")
    coded, words = encode_ids(raw)
    t = pivot.local_triangles(Graph.of(coded)).join(words, "id")
    assert {r.name: r.triangles for r in t.collect()} == {"a": 1, "b": 1, "c": 1} and words.agg(F.max("id")).first()[0] == 2


def test_planner(spark, random_graph):
    assert planner.choose_rho(0, 64, 1) == 3 and planner.choose_rho(10**6, 64, 64 * 10**6) == 5 and planner.choose_rho(100, 64, 1) == 10
    seen = set()
    path, star, clique = Graph(tables.path(spark, 100)), Graph(tables.star(spark, 100)), Graph(tables.clique(spark, 60))
    for g, memory in ((random_graph, 1 << 30), (random_graph, 1 << 10), (path, 1 << 30), (star, 1 << 30), (clique, 1 << 30), (clique, 1 << 12)):
        p, row = planner.plan_triangles(g, memory), planner.plan_table(g, memory).first()
        assert (p.method, p.rho, p.edges, p.full_wedges, p.ranked_wedges, p.part_edges) == (row.choice, row.part_rho, row.m, row.full_wedges, row.ranked_wedges, row.part_edges)
        assert p.rho == planner.choose_rho(p.edges, 64, memory) and planner.plan_triangles(g, memory, black_box=True).method == "part"
        assert clustering.clustering(g, "auto", task_memory=memory).count() == g.degrees.count()
        seen.add(p.method)
    assert seen == {"ranked", "intersect", "part"}


def test_waves_read_only_their_pairs(spark, random_graph, tmp_path):
    for rho, waves in ((6, 4), (8, 20), (16, 10), (31, 20), (5, 40)):
        dealt = parts.wave_triples(rho, waves)
        assert sorted(t for w in dealt for t in w) == sorted(combinations(range(rho), 3)) and len(dealt) <= waves
        share = sum(len(parts.wave_pairs(w)) for w in dealt) / len(dealt) / (rho * (rho + 1) / 2)
        assert share <= 0.6
    from triadic.sources.staging import stage

    p = parts.with_parts(random_graph.edges, 8)
    stored = stage(p.select("u", "v", F.least("pu", "pv").alias("pi"), F.greatest("pu", "pv").alias("pj")), f"file://{tmp_path}/pairs", ["pi", "pj"])
    for mine in parts.wave_triples(8, 20)[:3]:
        rows = parts.wave_edges(stored, mine)
        assert {(r.pi, r.pj) for r in rows.select("pi", "pj").distinct().collect()} <= set(parts.wave_pairs(mine))
        text = planner.plan_text(rows)
        assert "PartitionFilters: [" in text and "PartitionFilters: []" not in text and "DataFilters: []" in text  # folders are left out, not rows


def test_hubs_do_not_pivot_in_the_sql_kernel(spark):
    """A hub of least id: ranked by degree, no node of a triple pivots over more than a few neighbours."""
    n = 300
    g = graph(spark, [(0, i) for i in range(1, n)] + [(i, i % (n - 1) + 1) for i in range(1, n)])
    want = local(pivot.local_triangles(g))
    assert want[0] == n - 1 and local(parts.local_part_triples(g, 4, kernel="sql")) == want
    text = planner.plan_text(parts.local_part_triples(g, 4, kernel="sql"))
    assert "Python" not in text and "Arrow" not in text


def test_hub_graph_has_the_published_kind_of_skew(spark):
    g = Graph.of(tables.hubs(spark), "u", "v").staged()
    r = measures.reduction_factor(g).first()
    assert r.factor > 300 and measures.max_pivot_load(g).first().ok


def test_windows_by_ranges(spark):
    import pandas as pd

    rnd = np.random.default_rng(1)
    pdf = pd.DataFrame({"id": np.arange(503), "x": rnd.integers(0, 40, 503), "w": rnd.integers(0, 9, 503)})
    df = spark.createDataFrame(pdf).repartition(5)
    want = pdf.sort_values(["x", "id"]).reset_index(drop=True)
    order = [F.col("x"), F.col("id")]
    place = {r.id: r.place for r in ranges.places(df, order).collect()}
    assert place == {i: k + 1 for k, i in enumerate(want.id)}
    for n in (1, 7, 10, 600):
        tile = {r.id: r.tile for r in ranges.tiles(df, order, n).collect()}
        assert tile == {i: int(t) for t, part in enumerate(np.array_split(want.id.to_numpy(), n), 1) for i in part}
    share = {r.id: r.share for r in ranges.running_share(df, order, F.col("w")).collect()}
    assert all(abs(share[i] - s) < 1e-12 for i, s in zip(want.id, want.w.cumsum() / want.w.sum(), strict=True))
    got = {r.id: (r.cd, r.pr) for r in ranges.distribution(df, "x").collect()}
    rank, upto = pdf.x.rank(method="min"), pdf.x.rank(method="max")
    assert all(abs(got[i][0] - upto[i] / 503) < 1e-12 and abs(got[i][1] - (rank[i] - 1) / 502) < 1e-12 for i in range(503))
    assert ranges.places(df.limit(0), order).count() == 0


def test_common_neighbours_are_guarded(random_graph):
    for f in (motifs.common_neighbours, motifs.count_k23, pivot.open_wedges):
        with pytest.raises(ValueError):
            f(random_graph, 10)


def test_files(spark, tmp_path, random_graph):
    to = f"file://{tmp_path}"
    g = random_graph
    edges = sorted(map(tuple, g.edges.collect()))
    tables.write_edge_list(g, f"{to}/tsv")
    assert sorted(map(tuple, normalise(tables.read_edge_list(spark, f"{to}/tsv")).collect())) == edges
    for form in ("parquet", "orc", "json"):
        g.edges.write.format(form).save(f"{to}/{form}")
        assert sorted(map(tuple, normalise(tables.read_edges(spark, f"{to}/{form}", form, "u", "v")).collect())) == edges
    (tmp_path / "bad.txt").write_text("# head\n1\t2\nx\ty\n2\t3\n\n3\t1\n")
    assert one(pivot.count_triangles(Graph.of(tables.read_edge_list(spark, f"{to}/bad.txt")))) == 1
    (tmp_path / "adj.txt").write_text("1 2 3\n2 3\nq 4\n5\n")
    assert one(pivot.count_triangles(Graph.of(tables.read_adjacency(spark, f"{to}/adj.txt")))) == 1
    tables.write_graph(g, f"{to}/graph")
    assert one(pivot.count_triangles(tables.read_graph(spark, f"{to}/graph"))) == one(pivot.count_triangles(g))
    tables.write_clustering(clustering.clustering(g), f"{to}/cc")
    assert spark.read.parquet(f"{to}/cc").count() == g.degrees.count()
    for df, n in ((tables.star(spark, 5), 5), (tables.path(spark, 5), 4), (tables.bipartite(spark, 2, 3), 6), (tables.clique(spark, 5), 10)):
        assert df.count() == n


def test_bounded_estimate(random_graph):
    g = random_graph
    total, m = one(pivot.count_triangles(g)), g.edges.count()
    exact = baselines.estimate_bounded(g, m).first()
    assert exact.estimate == exact.sampled_triangles == total == baselines.estimate_bounded(g, 10 * m).first().estimate
    near = [baselines.estimate_bounded(g, 3 * m // 4, seed).first().estimate for seed in range(4)]
    assert abs(np.mean(near) / total - 1) < 0.25
    assert baselines.estimate_bounded(Graph(g.edges.limit(0)), 5).first().estimate == 0
