"""DuckDB text of the workload graphs and of what queries share."""

from __future__ import annotations

from ..operators.graph import FACTOR, MODULUS, OFFSET

_LI = "(SELECT l_orderkey, l_partkey, l_suppkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey) li"
EVENTS = "(SELECT event_id, user_id, ts, dense_rank() OVER (ORDER BY event_type) AS type, json_extract_string(props, '$.k')::BIGINT AS k FROM events) ev"
RAW = {
    "trade": f"SELECT 3*o_custkey AS src, 3*l_partkey+1 AS dst FROM {_LI} UNION ALL SELECT 3*o_custkey, 3*l_suppkey+2 FROM {_LI} UNION ALL SELECT 3*l_partkey+1, 3*l_suppkey+2 FROM {_LI}",
    "copurchase": "SELECT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey",
    "coship": "SELECT a.l_suppkey AS src, b.l_suppkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey",
    "nationhub": f"SELECT 3*c_custkey AS src, 3*c_nationkey::BIGINT+2 AS dst FROM customer UNION ALL SELECT 3*s_suppkey+1, 3*s_nationkey::BIGINT+2 FROM supplier UNION ALL SELECT 3*o_custkey, 3*l_suppkey+1 FROM {_LI}",
    "eventhub": f"SELECT 3*user_id AS src, 3*type+1 AS dst FROM {EVENTS} UNION ALL SELECT 3*user_id, 3*k+2 FROM {EVENTS} UNION ALL SELECT 3*type+1, 3*k+2 FROM {EVENTS}",
    "partsupp": "SELECT 2*l_partkey AS src, 2*l_suppkey+1 AS dst FROM lineitem",
    "chain": "SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem",
}


COSINE = "WITH v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings), p AS (SELECT a.vec_id AS src, b.vec_id AS dst, list_inner_product(a.e, b.e) / (sqrt(list_inner_product(a.e, a.e)) * sqrt(list_inner_product(b.e, b.e))) AS cosine FROM v a, v b WHERE a.vec_id < b.vec_id)"
WEB = "SELECT 'h:' || host AS src, 'r:' || href AS dst FROM pl UNION ALL SELECT 'h:' || host, 'p:' || page_id FROM pl UNION ALL SELECT 'r:' || href, 'p:' || page_id FROM pl"
PAGES = "pl AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)"


def affine(x: str, seed: int = 0) -> str:
    a, b = (FACTOR + 2 * seed * 40503) % MODULUS or 1, (OFFSET + seed * 7919) % MODULUS
    return f"((({x} % {MODULUS}) * {a} + {b}) % {MODULUS})"


def part(x: str, rho: int) -> str:
    return f"({affine(x)} % {rho})::INT"


RAW["weblink"] = f"WITH {PAGES} {WEB}"
RAW["similar"] = f"{COSINE} SELECT src, dst FROM p WHERE round(cosine, 9) >= 0.3"
RAW["lollipop"] = "SELECT a.i AS src, b.i AS dst FROM range(32) a(i), range(32) b(i) WHERE a.i < b.i UNION ALL SELECT i, i + 1 FROM range(31, 1023) p(i)"
RAW["hubs"] = f"SELECT i AS src, {affine('i', 3)} % 10000 AS dst FROM range(10000) n(i) UNION ALL SELECT i, 10000 + h FROM range(10000) n(i), range(8) k(h) WHERE ({affine('(i * 8 + h)')} // 64) % 2 = 0"


def steps(raw: str, p: str = "") -> str:
    """CTEs over raw edges: e (canonical), arcs, deg, rk (ranked), outs (ranked out-degrees), tri (by ids), loc (per node)."""
    return f"""
    {p}raw AS ({raw}),
    {p}e AS (SELECT DISTINCT least(src, dst) AS u, greatest(src, dst) AS v FROM {p}raw WHERE src <> dst),
    {p}arcs AS (SELECT u AS src, v AS dst FROM {p}e UNION ALL SELECT v, u FROM {p}e),
    {p}deg AS (SELECT src AS id, count(*)::BIGINT AS degree FROM {p}arcs GROUP BY src),
    {p}ends AS (SELECT u, v, a.degree AS du, b.degree AS dv FROM {p}e JOIN {p}deg a ON a.id = u JOIN {p}deg b ON b.id = v),
    {p}rk AS (SELECT CASE WHEN du < dv OR (du = dv AND u < v) THEN u ELSE v END AS lo, CASE WHEN du < dv OR (du = dv AND u < v) THEN v ELSE u END AS hi,
                     least(du, dv) AS lo_deg, greatest(du, dv) AS hi_deg FROM {p}ends),
    {p}outs AS (SELECT lo AS id, count(*)::BIGINT AS n FROM {p}rk GROUP BY lo),
    {p}tri AS (SELECT a.u AS x, a.v AS y, b.v AS z FROM {p}e a JOIN {p}e b ON a.u = b.u AND a.v < b.v JOIN {p}e c ON c.u = a.v AND c.v = b.v),
    {p}loc AS (SELECT id, count(*)::BIGINT AS triangles FROM (SELECT x AS id FROM {p}tri UNION ALL SELECT y FROM {p}tri UNION ALL SELECT z FROM {p}tri) GROUP BY id),
    {p}cl AS (SELECT d.id, degree, coalesce(triangles, 0)::BIGINT AS triangles,
                     CASE WHEN degree > 1 THEN (2 * coalesce(triangles, 0))::DOUBLE / (degree * (degree - 1))::DOUBLE END AS cc FROM {p}deg d LEFT JOIN {p}loc l ON l.id = d.id)"""


def on(workload: str, select: str) -> str:
    return f"WITH {steps(RAW[workload])} {select}"


def each(workloads: list[str], select: str) -> str:
    """The select (with {w} before CTE names and {name} for the workload) over several graphs, as one union."""
    ctes = ",".join(steps(RAW[w], f"{w}_") for w in workloads)
    return f"WITH {ctes} " + " UNION ALL ".join(select.format(w=f"{w}_", name=w) for w in workloads)


def triples(rho: int) -> str:
    """CTEs: trip (the triples of parts with their key), pk (which pairs of parts a triple holds)."""
    return f"""trip AS (SELECT a::INT AS a, b::INT AS b, c::INT AS c, ((a * {rho} + b) * {rho} + c)::BIGINT AS key
                 FROM range({rho}) x(a), range({rho}) y(b), range({rho}) z(c) WHERE a < b AND b < c),
    pk AS (SELECT DISTINCT least(i, j) AS i, greatest(i, j) AS j, key FROM (SELECT key, unnest([a, b, c]) AS i, a, b, c FROM trip) s, LATERAL (SELECT unnest([a, b, c]) AS j))"""


RANK_ORDER = """SELECT list_sort([{{d: a.degree, i: x}}, {{d: b.degree, i: y}}, {{d: c.degree, i: z}}]) AS t
    FROM tri JOIN deg a ON a.id = x JOIN deg b ON b.id = y JOIN deg c ON c.id = z""".replace("{{", "{").replace("}}", "}")
