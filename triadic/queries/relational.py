"""Queries of the operators around the methods: sources, filters, joins, aggregations, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions import udfs
from ..operators import clustering as C
from ..operators import graph as G
from ..operators import measures as M
from ..operators import motifs, parts, pivot, ranges
from ..operators import relational as R
from ..sources import staging, tables
from ..sources import workloads as W
from . import sql
from .core import ORACLE as CORE
from .core import on

QUERIES: dict = {}
ORACLE: dict = {}


def add(name: str, query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLE[name] = oracle


def year_graph(spark, sf, year: int) -> G.Graph:
    o = tables.load(spark, sf, "orders", ["o_orderkey", "o_custkey", "o_orderdate"]).filter((F.col("o_orderdate") >= f"{year}-01-01") & (F.col("o_orderdate") < f"{year + 1}-01-01"))
    i = tables.load(spark, sf, "lineitem", ["l_orderkey", "l_suppkey"])
    return G.Graph.of(i.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select(W.kind("o_custkey", 0).alias("src"), W.kind("l_suppkey", 2).alias("dst")))


def _year(y: int) -> str:
    return f"SELECT DISTINCT 3*o_custkey AS u0, 3*l_suppkey+2 AS v0 FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderdate >= TIMESTAMP '{y}-01-01' AND o_orderdate < TIMESTAMP '{y + 1}-01-01'"


_UV = "SELECT least(u0, v0) AS u, greatest(u0, v0) AS v FROM ({})"
SEG = "FURNITURE"


# sources and sinks
def _roundtrip(spark, sf):
    g = W.graph(spark, sf, "chain")
    to = f"{staging.shared_folder(spark)}/graph-chain"
    tables.write_graph(g, to)
    return tables.read_graph(spark, to).ranked


def _edge_list(spark, sf):
    g = W.graph(spark, sf, "chain")
    to = f"{staging.shared_folder(spark)}/chain-tsv"
    tables.write_edge_list(g, to)
    return G.normalise(tables.read_edge_list(spark, to))


def _from_query(spark, sf):
    tables.load(spark, sf, "lineitem", ["l_partkey", "l_suppkey"]).createOrReplaceTempView("_lines_of_query")
    return tables.from_query(spark, "SELECT 2 * l_partkey AS src, 2 * l_suppkey + 1 AS dst FROM _lines_of_query").edges


add("src_edge_list", _edge_list, CORE["g_normalise"])
add("src_query", _from_query, "SELECT DISTINCT least(2*l_partkey, 2*l_suppkey+1) AS u, greatest(2*l_partkey, 2*l_suppkey+1) AS v FROM lineitem")
add("sink_roundtrip", _roundtrip, sql.on("chain", "SELECT lo, hi, lo_deg, hi_deg FROM rk"))

# filters
add("f_year_graph", lambda s, d: year_graph(s, d, 1995).edges, _UV.format(_year(1995)))


def _node(spark, sf):
    c = tables.load(spark, sf, "customer", ["c_custkey", "c_mktsegment"]).filter(F.col("c_mktsegment") == SEG).select(W.kind("c_custkey", 0).alias("id"))
    g = W.graph(spark, sf, "nationhub")
    others = g.degrees.filter("id % 3 <> 0").select("id")
    return R.node_filter(g, c.unionByName(others)).edges


add("f_node", _node, sql.on("nationhub", f"SELECT u, v FROM e WHERE (u % 3 <> 0 OR u IN (SELECT 3*c_custkey FROM customer WHERE c_mktsegment = '{SEG}')) AND (v % 3 <> 0 OR v IN (SELECT 3*c_custkey FROM customer WHERE c_mktsegment = '{SEG}'))"))
add("f_degree", on("eventhub", lambda g: R.degree_filter(g, 10, 100).edges), sql.on("eventhub", "SELECT u, v FROM e WHERE u IN (SELECT id FROM deg WHERE degree BETWEEN 10 AND 100) AND v IN (SELECT id FROM deg WHERE degree BETWEEN 10 AND 100)"))
add("f_drop_hubs", on("eventhub", lambda g: R.drop_hubs(g, 5).edges), sql.on("eventhub", "SELECT u, v FROM e, (SELECT list(id) AS h FROM (SELECT id FROM deg ORDER BY degree DESC, id LIMIT 5)) WHERE NOT list_contains(h, u) AND NOT list_contains(h, v)"))
_CORE_ROUNDS = 12  # the twin peels so often; the query until nothing changes
_PEEL = "".join(f", d{i} AS MATERIALIZED (SELECT id FROM (SELECT u AS id FROM e{i} UNION ALL SELECT v FROM e{i}) GROUP BY id HAVING count(*) >= 2), e{i + 1} AS MATERIALIZED (SELECT u, v FROM e{i} JOIN d{i} a ON a.id = u JOIN d{i} b ON b.id = v)" for i in range(_CORE_ROUNDS))
add("f_k_core", lambda s, d: R.k_core(W.graph(s, d, "similar"), 2, 1000).degrees, f"WITH e0 AS MATERIALIZED ({sql.RAW['similar'].replace('SELECT src, dst FROM p', 'SELECT src AS u, dst AS v FROM p')}){_PEEL} SELECT id, count(*)::BIGINT AS degree FROM (SELECT u AS id FROM e{_CORE_ROUNDS} UNION ALL SELECT v FROM e{_CORE_ROUNDS}) GROUP BY id")
add("f_ego", on("trade", lambda g: R.ego(g, 297).edges), f"WITH {sql.steps(sql.RAW['trade'])}, near AS MATERIALIZED (SELECT u + v - 297 AS id FROM e WHERE u = 297 OR v = 297 UNION ALL SELECT 297) SELECT u, v FROM e JOIN near a ON a.id = u JOIN near b ON b.id = v")
add("f_kind", on("trade", lambda g: g.degrees.groupBy(R.node_kind(F.col("id")).alias("kind")).agg(F.count(F.lit(1)).alias("nodes"), F.sum("degree").alias("ends"))), sql.on("trade", "SELECT ['customer','part','supplier'][(id % 3 + 1)::INT] AS kind, count(*)::BIGINT AS nodes, sum(degree)::BIGINT AS ends FROM deg GROUP BY 1"))
add("f_open_interval", on("nationhub", lambda g: C.open_interval(C.clustering(g))), sql.on("nationhub", "SELECT id, degree, triangles, cc FROM cl WHERE cc > 0 AND cc < 1"))
add("f_nulls", lambda s, d: W.chain(s, d).agg(F.count_if(F.col("dst").isNull()).alias("no_successor"), F.count_if(F.col("src") == F.col("dst")).alias("loops"), F.count_if(F.col("src").eqNullSafe(F.col("dst"))).alias("same")), sql.on("chain", "SELECT count(*) FILTER (dst IS NULL)::BIGINT AS no_successor, count(*) FILTER (src = dst)::BIGINT AS loops, count(*) FILTER (src IS NOT DISTINCT FROM dst)::BIGINT AS same FROM raw"))

# joins
add("j_broadcast_degree", on("chain", lambda g: G.rank_edges(g.edges, strategy="broadcast")), sql.on("chain", "SELECT lo, hi, lo_deg, hi_deg FROM rk"))
add("j_wedge_merge", on("chain", lambda g: pivot.wedges(g.ranked, strategy="merge")), CORE["m_wedges"])
add("j_closure_hash", on("chain", lambda g: pivot.triangles(g, "hash")), CORE["m_triangles"])
add("j_rank_theta", on("eventhub", lambda g: pivot.wedges(g.ranked).groupBy("pivot").agg(F.count(F.lit(1)).alias("wedges"))), sql.on("eventhub", "SELECT id AS pivot, (n * (n - 1) // 2)::BIGINT AS wedges FROM outs WHERE n > 1"))
_COS_ROUNDED = f"{sql.COSINE} SELECT src, dst, round(round(cosine, 6), 4) AS cosine FROM p WHERE round(cosine, 9) >= 0.3"
add("j_similar_pairs", lambda s, d: W.similar_by_loop(s, d).select("src", "dst", F.round("cosine", 4).alias("cosine")), _COS_ROUNDED)
add("j_similar_blocks", lambda s, d: W.similar(s, d, block=200).select("src", "dst", F.round("cosine", 4).alias("cosine")), _COS_ROUNDED)
add("j_zero_nodes", on("nationhub", lambda g: C.clustering(g).filter("triangles = 0").select("id", "degree")), sql.on("nationhub", "SELECT id, degree FROM cl WHERE triangles = 0"))
add("j_closed_semi", on("chain", lambda g: pivot.closed_wedges(g).groupBy("pivot").agg(F.count(F.lit(1)).alias("closed"))), sql.on("chain", f"SELECT t[1].i AS pivot, count(*)::BIGINT AS closed FROM ({sql.RANK_ORDER}) GROUP BY 1"))
add("j_open_anti", on("eventhub", pivot.open_counts), sql.on("eventhub", "SELECT id AS pivot, (degree * (degree - 1) // 2 - triangles)::BIGINT AS open FROM cl WHERE degree * (degree - 1) // 2 > triangles"))
add("j_method_diff", on("chain", lambda g: R.diff_counts(pivot.local_triangles(g), parts.local_part_triples(g, 5))), "SELECT 0::BIGINT AS id, 0::BIGINT AS a, 0::BIGINT AS b WHERE false")


def _seconds(spark, sf):
    return tables.load(spark, sf, "events", ["event_id", "user_id", "ts", "event_type"]).withColumn("at", F.unix_timestamp("ts"))


_EV = "(SELECT event_id, user_id, event_type, ts, value, floor(epoch(ts))::BIGINT AS sec FROM events)"
add("j_interval_pairs", lambda s, d: R.interval_pairs(_seconds(s, d), "event_id", "at", 60).groupBy("a").agg(F.count(F.lit(1)).alias("pairs")), f"SELECT p.event_id AS a, count(*)::BIGINT AS pairs FROM {_EV} p JOIN {_EV} q ON q.sec BETWEEN p.sec AND p.sec + 60 AND (p.sec < q.sec OR p.event_id < q.event_id) GROUP BY 1")


def _asof(spark, sf):
    """Before every event of another type, the user's last event of the first type."""
    e = _seconds(spark, sf)
    first = e.agg(F.min("event_type").alias("first"))  # one row
    e = e.crossJoin(F.broadcast(first))
    left = e.filter(F.col("event_type") != F.col("first")).select("event_id", "user_id", "at")
    right = e.filter(F.col("event_type") == F.col("first")).select("user_id", "at", F.col("event_id").alias("other")).groupBy("user_id", "at").agg(F.max("other").alias("other"))
    return R.asof_previous(left, right, "user_id", "at", "other").select("event_id", F.col("previous").alias("previous_event"))


_T = "(SELECT min(event_type) FROM events)"
add("j_asof", _asof, f"WITH l AS (SELECT event_id, user_id, sec FROM {_EV} ev WHERE event_type <> {_T}), r AS (SELECT user_id, sec, max(event_id) AS other FROM {_EV} ev WHERE event_type = {_T} GROUP BY 1, 2) SELECT event_id, other AS previous_event FROM l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.sec >= r.sec")
add("j_lateral_topk", on("chain", lambda g: R.top_neighbours(g, 3)), sql.on("chain", "SELECT src AS id, dst AS neighbour, place::INT AS place FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY degree DESC, dst) AS place FROM arcs JOIN deg ON id = dst) WHERE place <= 3"))

# aggregations
add("a_distinct_neighbours", lambda s, d: tables.load(s, d, "lineitem", ["l_partkey", "l_suppkey"]).groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.count(F.lit(1)).alias("rows")), "SELECT l_suppkey, count(DISTINCT l_partkey)::BIGINT AS parts, count(*)::BIGINT AS rows FROM lineitem GROUP BY 1")
def _approx(spark, sf):
    """Estimates against the exact number: within 10 % (five standard errors of 2 %), or within 1."""
    g = tables.load(spark, sf, "lineitem", ["l_partkey", "l_suppkey"]).groupBy("l_suppkey")
    t = g.agg(F.countDistinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("h"))
    near = lambda c: F.abs(F.col(c) - F.col("parts")) <= F.greatest(F.lit(1.0), F.col("parts") * 0.1)
    return t.select("l_suppkey", "parts", near("a").alias("approximate"), near("h").alias("sketched"))


add("a_approx_degree", _approx, "SELECT l_suppkey, count(DISTINCT l_partkey)::BIGINT AS parts, true AS approximate, true AS sketched FROM lineitem GROUP BY 1")
add("a_degree_hist", on("trade", lambda g: g.degrees.groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))), sql.on("trade", "SELECT degree, count(*)::BIGINT AS nodes FROM deg GROUP BY 1"))


def _band():
    return F.floor(F.log2("degree")).cast("int").alias("band")


_BAND_SQL = "floor(log2(degree))::INT AS band"
_KIND_SQL = "['customer','part','supplier'][(id % 3 + 1)::INT] AS kind"


def _cube(g):
    t = C.clustering(g).select(R.node_kind(F.col("id")).alias("kind"), _band(), "triangles")
    return t.cube("kind", "band").agg(F.sum("triangles").alias("triangles"), F.count(F.lit(1)).alias("nodes"), F.grouping_id().cast("int").alias("level"))


def _sets(g):
    C.clustering(g).select(R.node_kind(F.col("id")).alias("kind"), _band(), "triangles").createOrReplaceTempView("_nodes_of_sets")
    return g.edges.sparkSession.sql("SELECT kind, band, sum(triangles) AS triangles FROM _nodes_of_sets GROUP BY GROUPING SETS ((kind), (band), ())")


_NODES = f"(SELECT {_KIND_SQL}, {_BAND_SQL}, triangles FROM cl)"
add("a_cube_cc", on("trade", _cube), sql.on("trade", f"SELECT kind, band, sum(triangles)::BIGINT AS triangles, count(*)::BIGINT AS nodes, grouping_id(kind, band)::INT AS level FROM {_NODES} GROUP BY CUBE (kind, band)"))
add("a_grouping_sets", on("trade", _sets), sql.on("trade", f"SELECT kind, band, sum(triangles)::BIGINT AS triangles FROM {_NODES} GROUP BY GROUPING SETS ((kind), (band), ())"))


def _rollup(spark, sf):
    n, r = tables.load(spark, sf, "nation"), tables.load(spark, sf, "region")
    c = tables.load(spark, sf, "customer", ["c_custkey", "c_nationkey"])
    j = c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("customers"))


add("a_rollup_nation", _rollup, "SELECT r_name, n_name, count(*)::BIGINT AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
add("a_load_percentiles", on("nationhub", lambda g: M.load_by_bucket(g, "ranked").agg(*[F.round(F.expr(f"percentile(work, {q})"), 4).alias(n) for n, q in (("p50", 0.5), ("p95", 0.95), ("p99", 0.99))])), sql.on("nationhub", f"SELECT round(quantile_cont(work, 0.5), 4) AS p50, round(quantile_cont(work, 0.95), 4) AS p95, round(quantile_cont(work, 0.99), 4) AS p99 FROM (SELECT {sql.affine('id')} % 200 AS bucket, sum(n * (n - 1) // 2)::BIGINT AS work FROM outs GROUP BY 1)"))
add("a_top_pivot", on("trade", lambda g: M.out_degrees(g).agg(F.max_by("id", F.struct("n", -F.col("id"))).alias("id"), F.max("n").alias("n"))), sql.on("trade", "SELECT id, n FROM outs ORDER BY n DESC, id LIMIT 1"))
add("a_corr", on("trade", lambda g: C.clustering(g).agg(F.round(F.corr("degree", "cc"), 5).alias("corr"), F.round(F.stddev_samp("cc"), 5).alias("sd"))), sql.on("trade", "SELECT round(corr(degree, cc), 5) AS corr, round(stddev_samp(cc), 5) AS sd FROM cl WHERE cc IS NOT NULL"))
add("a_pivot_kind", on("trade", lambda g: g.degrees.select(R.node_kind(F.col("id")).alias("kind"), F.least(F.greatest(F.floor(F.log2("degree")), F.lit(3)), F.lit(10)).cast("int").alias("band")).groupBy("kind").pivot("band", list(range(3, 11))).count().na.fill(0).withColumnsRenamed({str(b): f"b{b}" for b in range(3, 11)})), sql.on("trade", f"SELECT kind, {', '.join(f'count(*) FILTER (band = {b})::BIGINT AS b{b}' for b in range(3, 11))} FROM (SELECT {_KIND_SQL}, least(greatest(floor(log2(degree)), 3), 10)::INT AS band FROM deg) GROUP BY kind"))
add("a_having_common", on("chain", lambda g: motifs.common_neighbours(g).filter("c >= 3")), sql.on("chain", "SELECT a.dst AS a, b.dst AS b, count(*)::BIGINT AS c FROM arcs a JOIN arcs b ON a.src = b.src AND a.dst < b.dst GROUP BY 1, 2 HAVING count(*) >= 3"))

# windows, sorts, limits


def _by_degree():
    return [F.col("degree"), F.col("id")]


add("win_dense_rank_id", on("eventhub", lambda g: ranges.places(g.degrees, _by_degree()).select("id", F.col("place").cast("long").alias("place"))), sql.on("eventhub", "SELECT id, row_number() OVER (ORDER BY degree, id)::BIGINT AS place FROM deg"))


def _kind_by_cc():
    return Window.partitionBy("kind").orderBy(F.col("cc").desc_nulls_last())


add("win_rank_cc", on("eventhub", lambda g: C.clustering(g).withColumn("kind", F.pmod("id", F.lit(3)).cast("int")).select("id", F.rank().over(_kind_by_cc()).alias("r"), F.dense_rank().over(_kind_by_cc()).alias("dr"))), sql.on("eventhub", "SELECT id, rank() OVER w::INT AS r, dense_rank() OVER w::INT AS dr FROM cl WINDOW w AS (PARTITION BY id % 3 ORDER BY cc DESC NULLS LAST)".replace("rank() OVER w::INT", "(rank() OVER w)::INT").replace("dense_(rank() OVER w)::INT", "(dense_rank() OVER w)::INT")))
add("win_chain_lead", W.chain, sql.RAW["chain"])
add("win_degree_decile", on("eventhub", lambda g: ranges.tiles(g.degrees, _by_degree(), 10, "decile").select("id", "decile")), sql.on("eventhub", "SELECT id, (ntile(10) OVER (ORDER BY degree, id))::INT AS decile FROM deg"))


add("win_cc_cdf", on("eventhub", lambda g: ranges.distribution(C.clustering(g).filter("cc is not null"), "cc").select("id", F.round("cd", 6).alias("cd"), F.round("pr", 6).alias("pr"))), sql.on("eventhub", "SELECT id, round(cume_dist() OVER w, 6) AS cd, round(percent_rank() OVER w, 6) AS pr FROM cl WHERE cc IS NOT NULL WINDOW w AS (ORDER BY cc)"))
add("win_wedge_concentration", on("eventhub", M.wedge_concentration), sql.on("eventhub", "SELECT (row_number() OVER w)::INT AS place, id, round(sum(wd) OVER (ORDER BY degree DESC, id ROWS UNBOUNDED PRECEDING)::DOUBLE / (SELECT sum(degree * (degree - 1) // 2) FROM deg), 6) AS share FROM (SELECT id, degree, degree * (degree - 1) // 2 AS wd FROM deg) WINDOW w AS (ORDER BY degree DESC, id)"))


def _hour():
    return Window.partitionBy("user_id").orderBy("at").rangeBetween(-3600, 0)


add("win_event_range", lambda s, d: _seconds(s, d).select("event_id", F.count(F.lit(1)).over(_hour()).alias("last_hour")), f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY sec RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW)::BIGINT AS last_hour FROM {_EV} ev")


def _customer():
    return Window.partitionBy("o_custkey").orderBy("l_orderkey", "l_partkey", "l_suppkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


add("win_first_partner", lambda s, d: W.lines(s, d).select("o_custkey", F.first("l_suppkey").over(_customer()).alias("first"), F.last("l_suppkey").over(_customer()).alias("last"), F.nth_value("l_suppkey", 2).over(_customer()).alias("second")).distinct(), "SELECT DISTINCT o_custkey, first_value(l_suppkey) OVER w AS \"first\", last_value(l_suppkey) OVER w AS \"last\", nth_value(l_suppkey, 2) OVER w AS \"second\" FROM lineitem JOIN orders ON l_orderkey = o_orderkey WINDOW w AS (PARTITION BY o_custkey ORDER BY l_orderkey, l_partkey, l_suppkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
add("win_degree", on("chain", lambda g: g.arcs.select("src", "dst", F.count(F.lit(1)).over(Window.partitionBy("src")).alias("degree"))), sql.on("chain", "SELECT src, dst, count(*) OVER (PARTITION BY src)::BIGINT AS degree FROM arcs"))
add("s_top_triangles", on("trade", lambda g: pivot.local_triangles(g).orderBy(F.col("triangles").desc(), "id").limit(10)), sql.on("trade", "SELECT id, triangles FROM loc ORDER BY triangles DESC, id LIMIT 10"))
add("s_top_cc", on("copurchase", lambda g: C.clustering(g).orderBy(F.col("cc").desc_nulls_last(), "id").limit(10)), sql.on("copurchase", "SELECT id, degree, triangles, cc FROM cl ORDER BY cc DESC NULLS LAST, id LIMIT 10"))
add("s_page", on("trade", lambda g: g.degrees.orderBy(F.col("degree").desc(), "id").offset(20).limit(10)), sql.on("trade", "SELECT id, degree FROM deg ORDER BY degree DESC, id LIMIT 10 OFFSET 20"))
add("s_global_sort", on("chain", lambda g: g.degrees.orderBy("id")), sql.on("chain", "SELECT id, degree FROM deg ORDER BY id"))


def _kind_by_degree():
    return Window.partitionBy("kind").orderBy(F.col("degree").desc(), "id")


add("s_topk_per_kind", on("trade", lambda g: g.degrees.withColumn("kind", R.node_kind(F.col("id"))).withColumn("place", F.row_number().over(_kind_by_degree())).filter("place <= 5")), sql.on("trade", f"SELECT * FROM (SELECT id, degree, kind, (row_number() OVER (PARTITION BY kind ORDER BY degree DESC, id))::INT AS place FROM (SELECT id, degree, {_KIND_SQL} FROM deg)) WHERE place <= 5"))

# sets
add("set_union_edges", lambda s, d: W.graph(s, d, "partsupp").edges.unionByName(W.graph(s, d, "chain").edges).distinct(), f"SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM ({sql.RAW['partsupp']} UNION ALL {sql.RAW['chain']}) WHERE src <> dst")
add("set_stable_edges", lambda s, d: year_graph(s, d, 1995).edges.intersect(year_graph(s, d, 1996).edges), f"{_UV.format(_year(1995))} INTERSECT {_UV.format(_year(1996))}")
add("set_lost_edges", lambda s, d: year_graph(s, d, 1995).edges.subtract(year_graph(s, d, 1996).edges), f"{_UV.format(_year(1995))} EXCEPT {_UV.format(_year(1996))}")


def _bags(spark, sf):
    """Lines by part and supplier: of all of them those shipped from 1995 on, less as many as were shipped in 1996."""
    i = tables.load(spark, sf, "lineitem", ["l_partkey", "l_suppkey", "l_shipdate"]).withColumn("year", F.year("l_shipdate"))
    of = lambda rows: rows.select(W.kind("l_partkey", 0, 2).alias("src"), W.kind("l_suppkey", 1, 2).alias("dst"))
    return of(i).intersectAll(of(i.filter("year >= 1995"))).exceptAll(of(i.filter("year = 1996")))


_LINES = "SELECT 2*l_partkey AS src, 2*l_suppkey+1 AS dst FROM lineitem"
add("set_bag_ops", _bags, f"({_LINES} INTERSECT ALL {_LINES} WHERE year(l_shipdate) >= 1995) EXCEPT ALL {_LINES} WHERE year(l_shipdate) = 1996")


# functions
def _with_functions(select: str, view: str, frame):
    def run(spark, sf):
        udfs.register(spark)
        frame(spark, sf).createOrReplaceTempView(view)
        return spark.sql(select)

    return run


_degrees = lambda s, d: W.graph(s, d, "chain").degrees
add("fn_math", _with_functions("SELECT id, choose2(degree) AS c2, choose3(degree) AS c3, floor(sqrt(degree)) AS root, pmod(id, 7) AS r, greatest(id, degree) AS g FROM _degrees_of_math", "_degrees_of_math", _degrees), sql.on("chain", "SELECT id, (degree * (degree - 1) // 2)::BIGINT AS c2, (degree * (degree - 1) * (degree - 2) // 6)::BIGINT AS c3, floor(sqrt(degree))::BIGINT AS root, id % 7 AS r, greatest(id, degree) AS g FROM deg"))
add("fn_affine", _with_functions("SELECT id, node_part(id, 16) AS part, multiplicity(1 + CAST(pmod(id, 3) AS INT), 16) AS z FROM _degrees_of_affine", "_degrees_of_affine", _degrees), sql.on("chain", f"SELECT id, {sql.part('id', 16)} AS part, (CASE 1 + id % 3 WHEN 3 THEN 1 WHEN 2 THEN 14 ELSE 105 END)::BIGINT AS z FROM deg"))
add("fn_date", lambda s, d: tables.load(s, d, "orders", ["o_orderkey", "o_orderdate"]).groupBy(F.year("o_orderdate").alias("y"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("m")).agg(F.count(F.lit(1)).alias("n"), F.min(F.unix_timestamp("o_orderdate")).alias("first"), F.max(F.unix_timestamp(F.col("o_orderdate") + F.expr("make_interval(0, 0, 1)"))).alias("week_after")), "SELECT year(o_orderdate)::INT AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, count(*)::BIGINT AS n, min(epoch(o_orderdate))::BIGINT AS \"first\", max(epoch(o_orderdate + INTERVAL 7 DAY))::BIGINT AS week_after FROM orders GROUP BY 1, 2")
add("fn_href", lambda s, d: W.pages(s, d).groupBy("href").agg(F.count(F.lit(1)).alias("links"), F.first(F.substring_index(F.lower("href"), "/", -1)).alias("leaf")), "SELECT href, count(*)::BIGINT AS links, string_split(lower(href), '/')[-1] AS leaf FROM (SELECT unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) GROUP BY href")
add("fn_host", lambda s, d: tables.load(s, d, "pages", ["page_id", "url"]).select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.concat_ws("|", F.parse_url("url", F.lit("PROTOCOL")), F.parse_url("url", F.lit("PATH"))).alias("rest")), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, regexp_extract(url, '^([a-z]+)://', 1) || '|' || regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS rest FROM pages")
add("fn_json", lambda s, d: tables.load(s, d, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k bigint")["k"].alias("k"), F.get_json_object("props", "$.missing").alias("none")), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k, NULL::VARCHAR AS none FROM events")
add("fn_map", lambda s, d: tables.load(s, d, "events", ["event_id", "props"]).select("event_id", F.map_filter(F.from_json("props", "map<string,bigint>"), lambda k, v: v > 50).alias("m")).select("event_id", F.size("m").alias("n"), F.element_at("m", "k").alias("k")), "SELECT event_id, (CASE WHEN json_extract_string(props, '$.k')::BIGINT > 50 THEN 1 ELSE 0 END)::INT AS n, CASE WHEN json_extract_string(props, '$.k')::BIGINT > 50 THEN json_extract_string(props, '$.k')::BIGINT END AS k FROM events")


def _arrays(g):
    a = G.adjacency(g.ranked).select("lo", F.transform("out", lambda x: x["id"]).alias("out"))
    return a.select("lo", F.size(F.filter("out", lambda x: x % 2 == 0)).alias("even"), F.exists("out", lambda x: x % 10 == 0).alias("tens"), F.aggregate("out", F.lit(0).cast("long"), lambda s, x: s + x).alias("total"), F.array_max("out").alias("largest"), F.size(F.arrays_zip("out", F.sequence(F.lit(1), F.size("out")))).alias("zipped"))


add("fn_array", on("chain", _arrays), sql.on("chain", "SELECT lo, (count(*) FILTER (hi % 2 = 0))::INT AS even, bool_or(hi % 10 = 0) AS tens, sum(hi)::BIGINT AS total, max(hi) AS largest, count(*)::INT AS zipped FROM rk GROUP BY lo"))


def _cosine(spark, sf):
    e = tables.load(spark, sf, "embeddings", ["vec_id", "embedding"])
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("next"))
    return e.join(b, "vec_id").select("vec_id", F.round(udfs.vector_cosine("embedding", "next"), 4).alias("cosine"))


add("fn_cosine", _cosine, "SELECT a.vec_id, round(list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / (sqrt(list_inner_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[])) * sqrt(list_inner_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[]))), 4) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
add("fn_null", on("nationhub", lambda g: C.clustering(g).select("id", C.coefficient(F.col("triangles"), F.col("degree")).isNull().alias("undefined"), F.nullif("triangles", F.lit(0)).alias("some"), F.coalesce(F.nullif("triangles", F.lit(0)), F.lit(-1)).alias("filled"))), sql.on("nationhub", "SELECT id, cc IS NULL AS undefined, nullif(triangles, 0) AS some, coalesce(nullif(triangles, 0), -1)::BIGINT AS filled FROM cl"))
add("fn_decimal", lambda s, d: tables.load(s, d, "lineitem", ["l_suppkey", "l_extendedprice"]).groupBy("l_suppkey").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("string").alias("price")), "SELECT l_suppkey, sum(l_extendedprice::DECIMAL(18,2))::VARCHAR AS price FROM lineitem GROUP BY 1")


def _udtf(spark, sf):
    udfs.register(spark)
    spark.range(16).selectExpr("CAST(id DIV 4 AS INT) AS i", "CAST(id % 4 AS INT) AS j").createOrReplaceTempView("_pairs_of_parts")
    return spark.sql("SELECT i, j, t.* FROM _pairs_of_parts, LATERAL part_triples(i, j, 4) t")


add("fn_part_triples", _udtf, f"WITH {sql.triples(4)}, ij AS (SELECT (x // 4)::INT AS i, (x % 4)::INT AS j FROM range(16) r(x)) SELECT i, j, a, b, c FROM ij, trip WHERE i IN (a, b, c) AND j IN (a, b, c)")


def _intersect(g):
    a = G.adjacency(g.ranked).select("lo", F.array_sort(F.transform("out", lambda x: x["id"])).alias("out"))
    b = a.select(F.col("lo").alias("hi"), F.col("out").alias("near"))
    return g.ranked.select("lo", "hi").join(a, "lo").join(b, "hi").select("lo", "hi", udfs.sorted_intersect_size("out", "near").alias("common"))


add("fn_intersect_size", on("chain", _intersect), sql.on("chain", "SELECT rk.lo, rk.hi, (SELECT count(*) FROM rk a JOIN rk b ON a.hi = b.hi WHERE a.lo = rk.lo AND b.lo = rk.hi)::INT AS common FROM rk WHERE rk.hi IN (SELECT lo FROM rk)"))
add("fn_reservoir", on("chain", lambda g: g.edges.groupBy(F.pmod("u", F.lit(10)).alias("g")).agg(udfs.edge_reservoir(F.col("u") * 100000 + F.col("v")).alias("r")).select("g", F.array_join(F.transform("r", lambda x: x.cast("string")), ",").alias("sample"))), sql.on("chain", f"SELECT g, string_agg(c::VARCHAR, ',' ORDER BY h, c) AS sample FROM (SELECT u % 10 AS g, u * 100000 + v AS c, {sql.affine('(u * 100000 + v)')} AS h, row_number() OVER (PARTITION BY u % 10 ORDER BY {sql.affine('(u * 100000 + v)')}, u * 100000 + v) AS k FROM e) WHERE k <= 8 GROUP BY g"))


def _sql_ranked(spark, sf):
    udfs.register_graph(W.graph(spark, sf, "chain"), "chain")
    return spark.sql("SELECT count(*) AS triangles FROM chain_ranked p JOIN chain_ranked q ON p.lo = q.lo AND (p.hi_deg < q.hi_deg OR (p.hi_deg = q.hi_deg AND p.hi < q.hi)) JOIN chain_ranked r ON r.lo = p.hi AND r.hi = q.hi")


add("sql_ranked", _sql_ranked, sql.on("chain", "SELECT count(*)::BIGINT AS triangles FROM tri"))


# weblink: string ids
def _weblink(spark, sf):
    coded, words = G.encode_ids(W.weblink(spark, sf))
    t = pivot.local_triangles(G.Graph.of(coded))
    return G.decode_ids(t, words).select("name", "triangles")


add("g_weblink_triangles", _weblink, f"WITH {sql.steps(sql.RAW['weblink'])} SELECT id AS name, triangles FROM loc")
