"""Queries of the methods, baselines, measures and experiments."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import baselines as B
from ..operators import clustering as C
from ..operators import graph as G
from ..operators import measures as M
from ..operators import motifs, parts, pivot
from ..plans import planner
from ..sources import workloads as W
from . import sql

ALL = ["trade", "copurchase", "nationhub", "eventhub", "partsupp", "coship", "chain"]
EVERY = [*ALL, "weblink", "similar", "lollipop", "hubs"]
RHOS = (4, 6, 8, 12)
SWEEP = (4, 6, 8, 10, 13, 16, 20, 24, 28, 31)
QUERIES: dict = {}
ORACLE: dict = {}


def add(name: str, query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLE[name] = oracle


def on(workload: str, f):
    """A query that applies f to a workload's graph."""
    return lambda spark, sf: f(W.graph(spark, sf, workload))


def over(names: list[str], f):
    return lambda spark, sf: M.over({w: W.graph(spark, sf, w) for w in names}, f)


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


# preparation
add("g_symmetrise", lambda s, d: G.symmetrise(W.chain(s, d)), sql.on("chain", "SELECT src, dst FROM arcs"))
add("g_normalise", lambda s, d: G.normalise(W.chain(s, d)), sql.on("chain", "SELECT u, v FROM e"))
add("g_arcs", on("chain", lambda g: g.arcs), sql.on("chain", "SELECT src, dst FROM arcs"))
add("g_degrees", on("trade", lambda g: g.degrees), sql.on("trade", "SELECT id, degree FROM deg"))
add("g_rank_edges", on("trade", lambda g: g.ranked), sql.on("trade", "SELECT lo, hi, lo_deg, hi_deg FROM rk"))
add("g_rank_by_id", on("trade", lambda g: G.rank_edges(g.edges, order="id").select("lo", "hi")), sql.on("trade", "SELECT u AS lo, v AS hi FROM e"))
add(
    "g_adjacency",
    on("chain", lambda g: G.adjacency(g.ranked).select("lo", F.size("out").cast("long").alias("out_degree"), F.array_join(F.transform("out", lambda x: x["id"].cast("string")), ",").alias("neighbours"))),
    sql.on("chain", "SELECT lo, count(*)::BIGINT AS out_degree, string_agg(hi::VARCHAR, ',' ORDER BY hi_deg, hi) AS neighbours FROM rk GROUP BY lo"),
)
add("g_induced", on("trade", lambda g: G.induced(g.edges, g.degrees.filter("id % 3 <> 2").select("id"))), sql.on("trade", "SELECT u, v FROM e WHERE u % 3 <> 2 AND v % 3 <> 2"))
add("g_encode", W.RAW["weblink"], f"WITH raw AS ({sql.RAW['weblink']}), ids AS (SELECT name, row_number() OVER (ORDER BY name) - 1 AS id FROM (SELECT src AS name FROM raw WHERE src <> dst UNION SELECT dst FROM raw WHERE src <> dst)) SELECT a.id AS src, b.id AS dst FROM raw JOIN ids a ON a.name = src JOIN ids b ON b.name = dst")
add("meas_profile", lambda s, d: G.profile(W.chain(s, d)), sql.on("chain", "SELECT (SELECT count(*) FROM deg)::BIGINT AS nodes, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM raw WHERE src <> dst))::BIGINT AS directed_edges, (SELECT count(*) FROM arcs)::BIGINT AS undirected_edges"))

# pivot methods
_RANKED_TRI = f"SELECT t[1].i AS x, t[2].i AS y, t[3].i AS z FROM ({sql.RANK_ORDER})"
_TOTAL = "SELECT count(*)::BIGINT AS triangles FROM tri"
_LOCAL = "SELECT id, triangles FROM loc"
add("m_wedges", on("chain", lambda g: pivot.wedges(g.ranked)), sql.on("chain", "SELECT p.lo AS pivot, p.hi AS a, q.hi AS b FROM rk p JOIN rk q ON p.lo = q.lo AND (p.hi_deg < q.hi_deg OR (p.hi_deg = q.hi_deg AND p.hi < q.hi))"))
add("m_wedges_array", on("chain", lambda g: pivot.wedges(g.ranked, "array")), ORACLE["m_wedges"])
add("m_triangles", on("chain", pivot.triangles), sql.on("chain", _RANKED_TRI))
add("m_triangles_tagged", on("eventhub", lambda g: pivot.triangles(g, "cogroup")), sql.on("eventhub", _RANKED_TRI))
add("m_triangles_intersect", on("chain", lambda g: pivot.triangles(g, "intersect")), sql.on("chain", _RANKED_TRI))
add("m_triangles_salted", on("eventhub", lambda g: pivot.triangles(g, "salted")), sql.on("eventhub", _RANKED_TRI))
add("m_ranked_total", on("trade", pivot.count_triangles), sql.on("trade", _TOTAL))
add("m_full_pivot_total", on("nationhub", pivot.count_full_pivot), sql.on("nationhub", _TOTAL))
add("m_full_pivot_local", on("chain", pivot.local_full_pivot), sql.on("chain", _LOCAL))
add("m_pivot_credits", on("trade", pivot.pivot_credits), sql.on("trade", f"SELECT t[1].i AS id, count(*)::BIGINT AS credits FROM ({sql.RANK_ORDER}) GROUP BY 1"))
add("m_local_triangles", on("trade", pivot.local_triangles), sql.on("trade", _LOCAL))
add("m_edge_support", on("copurchase", pivot.edge_support), sql.on("copurchase", "SELECT u, v, count(*)::BIGINT AS triangles FROM (SELECT x AS u, y AS v FROM tri UNION ALL SELECT x, z FROM tri UNION ALL SELECT y, z FROM tri) GROUP BY u, v"))

# part triples
add("m_part_total", on("trade", lambda g: parts.count_part_triples(g, 6)), sql.on("trade", _TOTAL))
add("m_part_local", on("trade", lambda g: parts.local_part_triples(g, 6)), sql.on("trade", _LOCAL))
add("m_part_first", on("trade", lambda g: parts.local_part_triples(g, 6, dedupe="first")), sql.on("trade", _LOCAL))
for _w in ("nationhub", "eventhub"):
    add(f"m_part_sqlkernel_{_w}", on(_w, lambda g: parts.local_part_triples(g, 6, kernel="sql")), sql.on(_w, _LOCAL))
add("m_part_sqlkernel", on("chain", lambda g: parts.local_part_triples(g, 6, kernel="sql")), sql.on("chain", _LOCAL))
add("m_part_kernel_full", on("chain", lambda g: parts.local_part_triples(g, 6, kernel="full")), sql.on("chain", _LOCAL))
add("m_part_kernel_bitset", on("chain", lambda g: parts.local_part_triples(g, 6, kernel="bitset")), sql.on("chain", _LOCAL))
add("m_part_waves", on("trade", lambda g: parts.local_part_waves(g, 6, 4)), sql.on("trade", _LOCAL))
add("m_part_balanced", on("eventhub", lambda g: parts.local_part_triples(g, 6, assign="balanced")), sql.on("eventhub", _LOCAL))
add("m_node_part", on("trade", lambda g: g.degrees.select("id", parts.node_part(F.col("id"), 4).alias("part"))), sql.on("trade", f"SELECT id, {sql.part('id', 4)} AS part FROM deg"))
add(
    "m_triple_expand",
    on("trade", lambda g: parts.expand(parts.with_parts(g.edges, 4), 4).select(*parts.unpacked(F.col("key"), 4)).groupBy("a", "b", "c").agg(F.count(F.lit(1)).alias("edges"))),
    f"WITH {sql.steps(sql.RAW['trade'])}, {sql.triples(4)} SELECT a, b, c, count(*)::BIGINT AS edges FROM trip, e WHERE {sql.part('u', 4)} IN (a, b, c) AND {sql.part('v', 4)} IN (a, b, c) GROUP BY a, b, c",
)
add("m_part_subgraph", on("trade", lambda g: parts.part_subgraph(g, 4, 0, 1, 3)), sql.on("trade", f"SELECT u, v FROM e WHERE {sql.part('u', 4)} IN (0, 1, 3) AND {sql.part('v', 4)} IN (0, 1, 3)"))


def _multiplicity(g: G.Graph) -> DataFrame:
    t = pivot.triangles(g).select(F.size(F.array_distinct(F.array(*[parts.node_part(F.col(c), 4) for c in "xyz"]))).alias("distinct_parts"))
    n = F.element_at(F.array(*[F.lit(parts.multiplicity(*p, 4)) for p in ((0, 0, 0), (0, 0, 1), (0, 1, 2))]), F.col("distinct_parts"))
    return t.groupBy("distinct_parts").agg(F.count(F.lit(1)).alias("triangles")).select("distinct_parts", n.cast("long").alias("multiplicity"), "triangles")


_DISTINCT = "len(list_distinct([{}, {}, {}]))".format(*(sql.part(c, 4) for c in "xyz"))
add("m_multiplicity", on("trade", _multiplicity), sql.on("trade", f"SELECT {_DISTINCT}::INT AS distinct_parts, (CASE {_DISTINCT} WHEN 3 THEN 1 WHEN 2 THEN 2 ELSE 3 END)::BIGINT AS multiplicity, count(*)::BIGINT AS triangles FROM tri GROUP BY 1, 2"))
add("a_part_types", on("trade", lambda g: parts.part_types(g, 4)), sql.on("trade", f"SELECT count(*) FILTER ({_DISTINCT} = 3)::BIGINT AS t3, count(*) FILTER ({_DISTINCT} = 2)::BIGINT AS t2, count(*) FILTER ({_DISTINCT} = 1)::BIGINT AS t1 FROM tri"))

# coefficients
add("m_clustering", on("trade", C.clustering), sql.on("trade", "SELECT id, degree, triangles, cc FROM cl"))
add("m_clustering_ranked", on("copurchase", lambda g: C.clustering(g, "ranked")), sql.on("copurchase", "SELECT id, degree, triangles, cc FROM cl"))
add("m_clustering_part", on("nationhub", lambda g: C.clustering(g, "part", rho=5)), sql.on("nationhub", "SELECT id, degree, triangles, cc FROM cl"))
add("m_clustering_def", on("chain", lambda g: C.clustering(g, "definition")), sql.on("chain", "SELECT id, degree, triangles, cc FROM cl"))
add("m_avg_cc", over(["trade", "nationhub"], lambda g: C.average_clustering(C.clustering(g, "lists"))), sql.each(["trade", "nationhub"], "SELECT '{name}' AS workload, round(avg(cc), 6) AS average_cc FROM {w}cl"))
add("m_transitivity", over(["trade", "nationhub"], C.transitivity), sql.each(["trade", "nationhub"], "SELECT '{name}' AS workload, round((SELECT sum(triangles) FROM {w}loc)::DOUBLE / (SELECT sum(degree * (degree - 1) // 2) FROM {w}deg)::DOUBLE, 6) AS transitivity"))
_BINS = "SELECT {name}least(floor(cc * 20), 19)::INT AS bin, count(*)::BIGINT AS nodes, round(count(*)::DOUBLE / (SELECT count(*) FROM {w}cl WHERE cc > 0 AND cc < 1), 6) AS share FROM {w}cl WHERE cc > 0 AND cc < 1 GROUP BY ALL"
add("m_cc_histogram", on("nationhub", lambda g: C.cc_histogram(C.clustering(g))), sql.on("nationhub", _BINS.format(name="", w="")))
_PICK = "SELECT id, degree, triangles, cc FROM cl WHERE degree >= {} AND cc IS NOT NULL ORDER BY cc{}, degree DESC, id LIMIT 20"
add("m_brokers", on("trade", lambda g: C.brokers(C.clustering(g), 50)), sql.on("trade", _PICK.format(50, "")))
add("m_tight_nodes", on("trade", lambda g: C.tight_nodes(C.clustering(g), 50)), sql.on("trade", _PICK.format(50, " DESC")))

# motifs
_COMMON = "cn AS (SELECT a.dst AS a, b.dst AS b, count(*)::BIGINT AS c FROM arcs a JOIN arcs b ON a.src = b.src AND a.dst < b.dst GROUP BY 1, 2)"
named = lambda m, f: lambda g: f(g).select(F.lit(m).alias("motif"), "count")
add("m_k23", on("partsupp", named("k23", motifs.count_k23)), f"WITH {sql.steps(sql.RAW['partsupp'])}, {_COMMON} SELECT 'k23' AS motif, sum(c * (c - 1) * (c - 2) // 6)::BIGINT AS count FROM cn")
add("m_c4", on("partsupp", named("c4", motifs.count_c4)), f"WITH {sql.steps(sql.RAW['partsupp'])}, {_COMMON} SELECT 'c4' AS motif, (sum(c * (c - 1) // 2) // 2)::BIGINT AS count FROM cn")
add("m_k4", on("chain", named("k4", motifs.count_k4)), sql.on("chain", "SELECT 'k4' AS motif, count(*)::BIGINT AS count FROM tri JOIN e p ON p.u = x JOIN e q ON q.u = y AND q.v = p.v JOIN e r ON r.u = z AND r.v = p.v"))
add("m_c4_hubs", on("hubs", named("c4", motifs.count_c4)), f"WITH {sql.steps(sql.RAW['hubs'])}, {_COMMON} SELECT 'c4' AS motif, (sum(c * (c - 1) // 2) // 2)::BIGINT AS count FROM cn")
add(
    "m_motif_parts",
    on("chain", lambda g: union([motifs.count_motif(g, "k4", 5), motifs.count_motif(g, "c4", 5), motifs.count_motif(g, "k23", 6), motifs.count_motif(g, "wedge", 4), motifs.count_motif(g, "triangle", 4)])),
    f"WITH {sql.steps(sql.RAW['chain'])}, {_COMMON} SELECT 'k4' AS motif, count(*)::BIGINT AS count FROM tri JOIN e p ON p.u = x JOIN e q ON q.u = y AND q.v = p.v JOIN e r ON r.u = z AND r.v = p.v UNION ALL SELECT 'c4', (sum(c * (c - 1) // 2) // 2)::BIGINT FROM cn UNION ALL SELECT 'k23', sum(c * (c - 1) * (c - 2) // 6)::BIGINT FROM cn UNION ALL SELECT 'wedge', sum(degree * (degree - 1) // 2)::BIGINT FROM deg UNION ALL SELECT 'triangle', count(*)::BIGINT FROM tri",
)
_PLAN_GRAPHS = [*ALL, "lollipop", "hubs"]
add(
    "m_plan",
    over(_PLAN_GRAPHS, lambda g: planner.plan_table(g, 1 << 24)),
    sql.each(
        _PLAN_GRAPHS,
        "SELECT '{name}' AS workload, *, CASE WHEN ranked_bytes <= least(intersect_bytes, part_bytes) THEN 'ranked' WHEN intersect_bytes <= part_bytes THEN 'intersect' ELSE 'part' END AS choice FROM (SELECT *, 24 * m + 24 * ranked_wedges AS ranked_bytes, 48 * m + 8 * ranked_wedges AS intersect_bytes, 96 * part_edges AS part_bytes FROM (SELECT *, floor(1.5 * (part_rho - 1) * (part_rho - 2) / part_rho * m)::BIGINT AS part_edges FROM (SELECT *, greatest(3, least(ceil(3 * sqrt(m * (128.0 / 16777216)::DOUBLE)), floor(sqrt(m))))::INT AS part_rho FROM (SELECT (SELECT count(*) FROM {w}e)::BIGINT AS m, (SELECT sum(degree * (degree - 1) // 2) FROM {w}deg)::BIGINT AS full_wedges, (SELECT coalesce(sum(n * (n - 1) // 2), 0) FROM {w}outs)::BIGINT AS ranked_wedges))))",
    ),
)

# baselines
_COIN = f"(({sql.affine('u')} * 31 + {sql.affine('v', 1)}) % 1000003) / 1000003.0::DOUBLE"


def _sample_sql(workload: str, p: float, head: str) -> str:
    raw = f"SELECT u AS src, v AS dst FROM (SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM ({sql.RAW[workload]}) WHERE src <> dst) WHERE {_COIN} < {p}"
    return f"SELECT {head} FROM (WITH {sql.steps(raw)} SELECT count(*)::BIGINT AS t FROM tri)"


add("b_edge_sample", on("copurchase", lambda g: B.estimate_total_sampled(g, 0.3)), _sample_sql("copurchase", 0.3, "0.3::DOUBLE AS p, t AS sampled_triangles, round(t / 0.3::DOUBLE / 0.3::DOUBLE / 0.3::DOUBLE, 3) AS estimate"))
_KEPT = 30_000
_FEW = f"SELECT u AS src, v AS dst FROM (SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM ({sql.RAW['copurchase']}) WHERE src <> dst) ORDER BY {sql.affine('u')} * 31 + {sql.affine('v', 1)}, u, v LIMIT {_KEPT}"
_CHANCE = " * ".join(f"((SELECT count(*) - {i} FROM ge)::DOUBLE / least({_KEPT - i}, (SELECT count(*) - {i} FROM ge)))" for i in range(3))
add("b_bounded", on("copurchase", lambda g: B.estimate_bounded(g, _KEPT)), f"WITH {sql.steps(sql.RAW['copurchase'], 'g')}, {sql.steps(_FEW)} SELECT {_KEPT}::BIGINT AS kept, t AS sampled_triangles, round(t * (1.0::DOUBLE * {_CHANCE}), 2) AS estimate FROM (SELECT count(*)::BIGINT AS t FROM tri)")
_K = 4
_MINS = ", ".join(f"min({sql.affine('dst', 1 + i)}) AS s{i}" for i in range(_K))
_SAME = " + ".join(f"(p.s{i} = q.s{i})::INT" for i in range(_K))
_MINHASH = f"sig AS (SELECT src, count(*) AS d, {_MINS} FROM arcs GROUP BY src), est AS (SELECT u, v, same / ({_K} + same) * dd AS common FROM (SELECT u, v, ({_SAME})::DOUBLE AS same, (p.d + q.d)::DOUBLE AS dd FROM e JOIN sig p ON p.src = u JOIN sig q ON q.src = v)), el AS (SELECT id, round(sum(common) / 2, 4) AS estimate FROM (SELECT u AS id, common FROM est UNION ALL SELECT v, common FROM est) GROUP BY id)"
add("b_minhash_local", on("eventhub", lambda g: B.estimate_local_minhash(g, _K).select("id", F.round("estimate", 2).alias("estimate"))), f"WITH {sql.steps(sql.RAW['eventhub'])}, {_MINHASH} SELECT id, round(estimate, 2) AS estimate FROM el")
add("b_bruteforce", on("trade", B.count_bruteforce), sql.on("trade", _TOTAL))
add("b_id_order", on("copurchase", B.count_id_order), sql.on("copurchase", _TOTAL))
add("b_hash_order", on("chain", lambda g: B.count_id_order(g, "hash")), sql.on("chain", _TOTAL))
add("b_sql_join", on("chain", B.count_sql_join), sql.on("chain", _TOTAL))
add(
    "c_error",
    on("eventhub", lambda g: B.relative_error(B.estimate_local_minhash(g, _K), pivot.local_triangles(g)).select("nodes", *[F.round(c, 2).alias(c) for c in ("mean_error", "p95_error", "max_error")])),
    f"WITH {sql.steps(sql.RAW['eventhub'])}, {_MINHASH} SELECT count(*)::BIGINT AS nodes, round(round(avg(err), 4), 2) AS mean_error, round(round(quantile_cont(err, 0.95), 4), 2) AS p95_error, round(round(max(err), 4), 2) AS max_error FROM (SELECT abs(coalesce(estimate, 0) - coalesce(triangles, 0)) / greatest(coalesce(triangles, 0), 1) AS err FROM loc FULL OUTER JOIN el ON el.id = loc.id)",
)
add("c_error_exact", on("chain", lambda g: B.relative_error(parts.local_part_triples(g, 4), pivot.local_triangles(g), "triangles")), sql.on("chain", "SELECT count(*)::BIGINT AS nodes, 0.0::DOUBLE AS mean_error, 0.0::DOUBLE AS p95_error, 0.0::DOUBLE AS max_error FROM loc"))

# measures
_FULL, _RANK = "(SELECT coalesce(sum(degree * (degree - 1) // 2), 0) FROM {w}deg)::BIGINT", "(SELECT coalesce(sum(n * (n - 1) // 2), 0) FROM {w}outs)::BIGINT"
add("c_wedges", over(ALL, lambda g: union([M.wedge_count(g, "full"), M.wedge_count(g, "ranked")])), sql.each(ALL, f"SELECT '{{name}}' AS workload, method, wedges, (2 * wedges)::BIGINT AS wedges_ordered, (10 * wedges)::BIGINT AS bytes FROM (SELECT 'full' AS method, {_FULL} AS wedges UNION ALL SELECT 'ranked', {_RANK})"))
add("c_reduction", over(ALL, M.reduction_factor), sql.each(ALL, f"SELECT '{{name}}' AS workload, \"full\", ranked, round(\"full\"::DOUBLE / ranked::DOUBLE, 4) AS factor FROM (SELECT {_FULL} AS \"full\", {_RANK} AS ranked)"))
add("w_table2", over(EVERY, M.reduction_factor), sql.each(EVERY, f"SELECT '{{name}}' AS workload, \"full\", ranked, round(\"full\"::DOUBLE / nullif(ranked, 0)::DOUBLE, 4) AS factor FROM (SELECT {_FULL} AS \"full\", {_RANK} AS ranked)"))
add("c_pivot_load", over(ALL, M.max_pivot_load), sql.each(ALL, "SELECT '{name}' AS workload, mo AS max_out, floor(sqrt(2.0 * m))::BIGINT AS bound, mo * mo <= 2 * m AS ok FROM (SELECT (SELECT max(n) FROM {w}outs)::BIGINT AS mo, (SELECT count(*) FROM {w}e)::BIGINT AS m)"))
add("c_closure_load", over(["chain", "nationhub"], M.max_closure_load), sql.each(["chain", "nationhub"], "SELECT '{name}' AS workload, (SELECT max(n) FROM (SELECT count(*) AS n FROM {w}rk p JOIN {w}rk q ON p.lo = q.lo AND (p.hi_deg < q.hi_deg OR (p.hi_deg = q.hi_deg AND p.hi < q.hi)) GROUP BY p.hi, q.hi))::BIGINT AS max_load"))
add("c_work_ratio", over(ALL, M.work_ratio), sql.each(ALL, f"SELECT '{{name}}' AS workload, m, wedges, round(wedges / pow(m::DOUBLE, 1.5), 6) AS ratio FROM (SELECT (SELECT count(*) FROM {{w}}e)::BIGINT AS m, {_RANK} AS wedges)"))
add(
    "c_degree_skew",
    over(ALL, M.degree_skew),
    sql.each(ALL, "SELECT '{name}' AS workload, count(*)::BIGINT AS nodes, max(degree) AS max_degree, round(max(degree)::DOUBLE / count(*), 6) AS max_share, round((SELECT sum(w) FROM (SELECT degree * (degree - 1) // 2 AS w FROM {w}deg ORDER BY degree DESC, id LIMIT 10))::DOUBLE / sum(degree * (degree - 1) // 2), 6) AS top_share FROM {w}deg"),
)


def _loads(rho: int) -> str:
    return f"(WITH {sql.triples(rho)}, cnt AS (SELECT least(p, q) AS i, greatest(p, q) AS j, count(*)::BIGINT AS n FROM (SELECT {sql.part('u', rho)} AS p, {sql.part('v', rho)} AS q FROM e) GROUP BY 1, 2), ld AS (SELECT pk.key, coalesce(sum(n), 0)::BIGINT AS n FROM pk LEFT JOIN cnt ON cnt.i = pk.i AND cnt.j = pk.j GROUP BY pk.key) SELECT {rho} AS rho, count(*)::BIGINT AS triples, max(n)::BIGINT AS max_edges, round(sum(n)::DOUBLE / count(*), 3) AS mean_edges, sum(n)::BIGINT AS total_edges, round(9.0::DOUBLE * (SELECT count(*) FROM e) / {rho * rho}, 3) AS predicted FROM ld)"


def _rhos(select: str, rhos=RHOS) -> str:
    return f"WITH {sql.steps(sql.RAW['trade'])} SELECT {select} FROM ({' UNION ALL '.join('SELECT * FROM ' + _loads(r) for r in rhos)})"


add("c_part_load", on("trade", lambda g: M.part_loads(g, RHOS)), _rhos("*"))
add("w_tradeoff", on("trade", lambda g: M.tradeoff(g, SWEEP, 1 / 16)), _rhos("rho, round(total_edges::DOUBLE / (SELECT count(*) FROM e), 4) AS disk, round(max_edges::DOUBLE / (SELECT count(*) FROM e), 4) AS memory, max_edges::DOUBLE / (SELECT count(*) FROM e) <= 0.0625 AS fits", SWEEP))
_ROWS = "SELECT {r} AS rho, (SELECT count(*) FROM (SELECT {p} AS p, {q} AS q FROM e) s JOIN (SELECT rho, key, i, j FROM pairs WHERE rho = {r}) pk ON pk.i = least(p, q) AND pk.j = greatest(p, q))::BIGINT AS \"rows\", (3 * ({r} - 1) * ({r} - 2) * (SELECT count(*) FROM e) // (2 * {r}))::BIGINT AS expected"
add(
    "c_part_total",
    on("nationhub", lambda g: union([M.shuffled_edges(g, r) for r in (4, 9)])),
    f"WITH {sql.steps(sql.RAW['nationhub'])}, pairs AS ({' UNION ALL '.join(f'SELECT {r} AS rho, * FROM (WITH {sql.triples(r)} SELECT key, i, j FROM pk)' for r in (4, 9))}) {' UNION ALL '.join(_ROWS.format(r=r, p=sql.part('u', r), q=sql.part('v', r)) for r in (4, 9))}",
)


def _work(rho: int) -> str:
    return f"(WITH {sql.triples(rho)} SELECT {rho} AS rho, sum(n * (n - 1) // 2)::BIGINT AS work, round(sum(n * (n - 1) // 2)::DOUBLE / pow((SELECT count(*) FROM e)::DOUBLE, 1.5), 6) AS ratio_m15 FROM (SELECT key, lo, count(*)::BIGINT AS n FROM (SELECT lo, {sql.part('lo', rho)} AS p, {sql.part('hi', rho)} AS q FROM rk) r JOIN pk ON pk.i = least(p, q) AND pk.j = greatest(p, q) GROUP BY key, lo))"


add("c_part_work", on("trade", lambda g: union([M.part_work(g, r) for r in (4, 8)])), f"WITH {sql.steps(sql.RAW['trade'])} SELECT * FROM {_work(4)} UNION ALL SELECT * FROM {_work(8)}")

# experiments
add("w_table1", lambda s, d: union([G.profile(W.RAW[w](s, d).select("src", "dst")).select(F.lit(w).alias("workload"), "*") for w in EVERY]), sql.each(EVERY, "SELECT '{name}' AS workload, (SELECT count(*) FROM {w}deg)::BIGINT AS nodes, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {w}raw WHERE src <> dst))::BIGINT AS directed_edges, (SELECT count(*) FROM {w}arcs)::BIGINT AS undirected_edges"))
add("w_cc_hist", over(["trade", "copurchase"], lambda g: C.cc_histogram(C.clustering(g, "lists"))), sql.each(["trade", "copurchase"], _BINS.replace("{name}", "'{name}' AS workload, ")))
_BUCKET = f"({sql.affine('id')} % 200)::INT AS bucket"
add("w_skew_full", on("nationhub", lambda g: M.load_by_bucket(g, "full")), sql.on("nationhub", f"SELECT {_BUCKET}, sum(degree * (degree - 1) // 2)::BIGINT AS work FROM deg GROUP BY 1"))
add("w_skew_ranked", on("nationhub", lambda g: M.load_by_bucket(g, "ranked")), sql.on("nationhub", f"SELECT {_BUCKET}, sum(n * (n - 1) // 2)::BIGINT AS work FROM outs GROUP BY 1"))
add("w_skew_part", on("nationhub", lambda g: M.part_load_by_bucket(g, 12)), f"WITH {sql.steps(sql.RAW['nationhub'])}, {sql.triples(12)} SELECT (key % 200)::INT AS bucket, count(*)::BIGINT AS work FROM (SELECT {sql.part('u', 12)} AS p, {sql.part('v', 12)} AS q FROM e) s JOIN pk ON pk.i = least(p, q) AND pk.j = greatest(p, q) GROUP BY 1")
_SPREAD = "round(max(work)::DOUBLE / avg(work), 4) AS max_over_mean, quantile_cont(work, 0.5) AS p50, round(quantile_cont(work, 0.99), 4) AS p99"


def _skews(g: G.Graph) -> DataFrame:
    loads = {"full": M.load_by_bucket(g, "full"), "ranked": M.load_by_bucket(g, "ranked"), "part": M.part_load_by_bucket(g, 12)}
    return union([M.spread(w).select(F.lit(m).alias("method"), "max_over_mean", "p50", F.round("p99", 4).alias("p99")) for m, w in loads.items()])


add("w_skew_summary", on("nationhub", _skews), " UNION ALL ".join(f"SELECT '{m}' AS method, {_SPREAD} FROM ({ORACLE['w_skew_' + m]})" for m in ("full", "ranked", "part")))


def _sampling(g: G.Graph) -> DataFrame:
    exact = pivot.count_triangles(g).select(F.col("triangles").alias("exact"))
    t = union([B.estimate_total_sampled(g, p) for p in (0.1, 0.3, 0.5)]).crossJoin(exact)  # one row
    return t.select("p", "sampled_triangles", "estimate", F.round(F.abs(F.col("estimate") - F.col("exact")) / F.col("exact"), 4).alias("rel_error"))


_EXACT = f"(WITH {sql.steps(sql.RAW['copurchase'])} SELECT count(*) FROM tri)"
add("w_sampling", on("copurchase", _sampling), " UNION ALL ".join(f"SELECT p, sampled_triangles, estimate, round(abs(estimate - {_EXACT}) / {_EXACT}, 4) AS rel_error FROM ({_sample_sql('copurchase', p, f'{p}::DOUBLE AS p, t AS sampled_triangles, round(t / {p}::DOUBLE / {p}::DOUBLE / {p}::DOUBLE, 3) AS estimate')})" for p in (0.1, 0.3, 0.5)))
