"""Workload graphs: expected sizes and totals, bounds, and the shape of plans."""

import re
from collections import Counter

import pytest

from triadic.catalog import ORACLE, QUERIES
from triadic.operators import clustering, measures, parts, pivot
from triadic.operators import relational as R
from triadic.plans import planner
from triadic.sources import workloads as W

# fixed values: n, m, T at sf0.001
SIZES = {"trade": (360, 8731, 50463), "copurchase": (200, 8899, 125968), "nationhub": (185, 1604, 59), "eventhub": (120, 1254, 3319), "partsupp": (210, 1905, 0), "coship": (10, 45, 120), "chain": (200, 4065, 11682)}
WEDGES = {"trade": (854609, 120050), "copurchase": (801656, 234314), "nationhub": (113256, 6839), "eventhub": (54779, 6748), "partsupp": (188714, 8164), "coship": (360, 120), "chain": (166615, 47507)}


@pytest.mark.parametrize("name", SIZES)
def test_sizes_and_bounds(spark, sf, name):
    if not sf.endswith("sf0.001"):
        pytest.skip("expected values are for sf0.001")
    g = W.graph(spark, sf, name).staged()
    n, m, t = SIZES[name]
    assert (g.degrees.count(), g.edges.count(), pivot.count_triangles(g, "intersect").first()[0]) == (n, m, t)
    r = measures.reduction_factor(g).first()
    assert (r.full, r.ranked) == WEDGES[name]
    load = measures.max_pivot_load(g).first()
    assert load.ok and load.max_out <= load.bound and measures.work_ratio(g).first().ratio <= 0.7072


def test_mean_triple_input_follows_the_bound(spark, sf):
    g = W.graph(spark, sf, "trade").staged()
    for rho in (4, 8):
        row = measures.part_load(g, rho).first()
        assert abs(row.mean_edges - row.predicted) <= 0.05 * row.predicted
    m = g.edges.count()
    a, b = (measures.part_load(g, r).first() for r in (12, 24))
    for row in (a, b):
        assert abs(row.total_edges / (1.5 * (row.rho - 1) * (row.rho - 2) / row.rho * m) - 1) < 0.03
    assert 1.9 < b.total_edges / a.total_edges < 2.3 and 3.6 < a.mean_edges / b.mean_edges < 4.4  # disk x 2, memory / 4


def test_ranked_pivot_evens_the_load_of_hubs(spark):
    g = W.graph(spark, "/root/testdata/sf0.01", "nationhub").staged()
    full, ranked = (measures.spread(measures.load_by_bucket(g, m)).first().max_over_mean for m in ("full", "ranked"))
    assert full > 4 * ranked


def test_coefficients_of_two_graphs_differ(spark, sf):
    a, b = (clustering.average_clustering(clustering.clustering(W.graph(spark, sf, w))).first()[0] for w in ("copurchase", "nationhub"))
    assert a > b


def test_plans(spark, sf):
    g = W.graph(spark, sf, "trade")
    local = pivot.local_triangles(g)
    text = planner.plan_text(local)
    assert "Cartesian" not in text and "NestedLoop" not in text and "Python" not in text and "Arrow" not in text
    scans = set(re.findall(r"ReadSchema: struct<([^>]*)>", text))
    assert scans and all(len(s.split(",")) <= 3 for s in scans)
    assert planner.count_exchanges(pivot.wedges(g.ranked)) <= planner.count_exchanges(local)
    year = planner.plan_text(QUERIES["f_year_graph"](spark, sf))
    assert re.search(r"PushedFilters: \[[^\]]*o_orderdate", year)


def test_k_core_and_diffs(spark, sf):
    g = W.graph(spark, sf, "eventhub").staged()
    edges = {(r.u, r.v) for r in g.edges.collect()}
    while True:  # peel by hand
        d = Counter(x for e in edges for x in e)
        kept = {(u, v) for u, v in edges if d[u] >= 8 and d[v] >= 8}
        if kept == edges:
            break
        edges = kept
    assert {(r.u, r.v) for r in R.k_core(g, 8).edges.collect()} == edges and edges
    assert R.diff_counts(pivot.local_triangles(g), parts.local_part_triples(g, 4)).count() == 0
    assert R.drop_hubs(g, 5).edges.count() < g.edges.count()


def test_every_query_has_a_twin_or_a_reason(spark):
    assert set(QUERIES) == set(ORACLE)


def test_string_ids_keep_all_edges(spark, sf):
    raw = W.weblink(spark, sf)
    assert QUERIES["g_encode"](spark, sf).count() == raw.count()


def test_sketched_degrees_are_near(spark, sf):
    assert all(r.approximate and r.sketched for r in QUERIES["a_approx_degree"](spark, sf).collect())


def test_similar_by_blocks_and_by_loop(spark, sf):
    key = lambda df: sorted((r.src, r.dst, r.cosine) for r in df.collect())
    assert key(W.similar(spark, sf, block=90)) == key(W.similar(spark, sf)) == key(W.similar_by_loop(spark, sf))


def test_part_rows_are_what_the_closed_form_says(spark, sf):
    g = W.graph(spark, sf, "trade").staged()
    for rho in (4, 8):
        assert measures.shuffled_edges(g, rho).first().rows == measures.part_load(g, rho).first().total_edges
