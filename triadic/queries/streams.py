"""Streaming queries over all of events, each with a batch twin in SQL."""

from __future__ import annotations

import time
import uuid

from pyspark.sql import functions as F

from ..sources import staging, tables
from ..sources import workloads as W
from ..streaming import edges as S
from . import sql

QUERIES: dict = {}
ORACLE: dict = {}


def _events(spark, sf, files: int = 1):
    """The stream of events; with files > 1, cut into so many files by time and read one file a batch."""
    if files == 1:
        return S.events(spark, f"{sf}/events.parquet")
    cut = f"{staging.shared_folder(spark)}/events-{files}-{abs(hash(sf))}"
    tables.load(spark, sf, "events").repartitionByRange(files, "ts").write.mode("overwrite").parquet(cut)
    return S.events(spark, cut, 1)


def _edges(spark, sf, files: int = 1):
    return S.edges(_events(spark, sf, files))


def _hub(spark, sf, files: int = 1):
    """ts and the edges of the eventhub workload."""
    e = W.typed_events(spark, sf, _events(spark, sf, files).withColumn("props", F.to_json(F.struct("k"))).drop("k"))
    u, t, k = W.kind("user_id", 0), W.kind("type", 1), W.kind("k", 2)
    return e.select("ts", F.explode(F.array(W._edge(u, t), W._edge(u, k), W._edge(t, k))).alias("e")).select("ts", "e.src", "e.dst")


def add(name, query, oracle):
    QUERIES[name], ORACLE[name] = query, oracle


_EDGES = "(SELECT ts, 3 * user_id AS src, 3 * json_extract_string(props, '$.k')::BIGINT + 2 AS dst FROM events) ed"
_CLOSED = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"


def _windows(spark, sf, *window):
    w = S.to_files(S.window_graph(_edges(spark, sf), *window))
    return w.groupBy(F.unix_timestamp("start").alias("at")).agg(F.count(F.lit(1)).alias("edges"), F.sum("n").alias("events"))


def _window_sql(hours: int, slide: int) -> str:
    step = slide * 3600
    starts = f"unnest(range(floor(epoch(ts) / {step})::BIGINT * {step} - {hours * 3600 - step}, floor(epoch(ts) / {step})::BIGINT * {step} + 1, {step}))"
    return f"SELECT st AS \"at\", count(*)::BIGINT AS edges, sum(n)::BIGINT AS events FROM (SELECT st, src, dst, count(*) AS n FROM (SELECT {starts} AS st, src, dst FROM {_EDGES}) WHERE st + {hours * 3600} <= epoch({_CLOSED}) GROUP BY ALL) GROUP BY st"


add("st_edges", lambda s, d: S.to_files(_edges(s, d)).groupBy("src").agg(F.count(F.lit(1)).alias("n"), F.sum("dst").alias("total")), f"SELECT src, count(*)::BIGINT AS n, sum(dst)::BIGINT AS total FROM {_EDGES} GROUP BY src")
def _thirds(spark, sf):
    """The events in three files, days 1-10, 11-20 and 21 on, one a batch."""
    cut = f"{staging.shared_folder(spark)}/events-thirds-{uuid.uuid4().hex}"
    e = tables.load(spark, sf, "events")
    day = F.dayofmonth("ts")
    for i, part in enumerate((day <= 10, (day > 10) & (day <= 20), day > 20)):
        e.filter(part).coalesce(1).sortWithinPartitions("ts").write.mode("append" if i else "overwrite").parquet(cut)
        time.sleep(1.1)  # a stream takes files by their time, which may be in whole seconds
    return S.edges(S.events(spark, cut, 1))


# The second batch meets the state of the first; at its end the first one's edges leave, but for those within two horizons of its last event.
_THIRDS = f"(SELECT src, dst, CASE WHEN day(ts) <= 10 THEN 1 WHEN day(ts) <= 20 THEN 2 ELSE 3 END AS b, ts FROM {_EDGES}) t"
add(
    "st_dedupe",
    lambda s, d: S.to_files(S.dedupe(_thirds(s, d)).select("src", "dst")).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("times")),
    f"WITH k AS (SELECT src, dst, min(ts) FILTER (b = 1) AS a, bool_or(b = 2) AS two, bool_or(b = 3) AS three FROM {_THIRDS} GROUP BY 1, 2), m AS (SELECT max(ts) AS last FROM {_THIRDS} WHERE b = 1) SELECT src, dst, ((a IS NOT NULL)::INT + (a IS NULL AND two)::INT + (three AND NOT (a IS NULL AND two) AND (a IS NULL OR a <= last - INTERVAL 2 HOUR))::INT)::BIGINT AS times FROM k, m",
)
add("st_tumbling", lambda s, d: _windows(s, d, "1 day"), _window_sql(24, 24))
add("st_sliding", lambda s, d: _windows(s, d, "1 day", "6 hours"), _window_sql(24, 6))
add(
    "st_session",
    lambda s, d: S.to_files(S.session_edges(_events(s, d))).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("events")),
    f"SELECT user_id, count(*)::BIGINT AS sessions, sum(n)::BIGINT AS events FROM (SELECT user_id, sid, count(*) AS n, max(ts) + INTERVAL 30 MINUTE AS fin FROM (SELECT user_id, ts, sum(CASE WHEN gap IS NULL OR gap >= 1800 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sid FROM (SELECT user_id, event_id, ts, epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap FROM events)) GROUP BY ALL) WHERE fin <= {_CLOSED} GROUP BY user_id",
)
_HUB_DAY = f"SELECT floor(epoch(ts) / 86400)::BIGINT * 86400 AS st, unnest([{{s: 3*user_id, d: 3*type+1}}, {{s: 3*user_id, d: 3*k+2}}, {{s: 3*type+1, d: 3*k+2}}]) AS p FROM {sql.EVENTS}"
add(
    "st_windowed_triangles",
    lambda s, d: S.windowed_triangles(_hub(s, d)).select(F.unix_timestamp("start").alias("at"), "triangles"),
    f"WITH e AS (SELECT DISTINCT st, least(p.s, p.d) AS u, greatest(p.s, p.d) AS v FROM ({_HUB_DAY})) SELECT a.st AS \"at\", count(*)::BIGINT AS triangles FROM e a JOIN e b ON a.st = b.st AND a.u = b.u AND a.v < b.v JOIN e c ON c.st = a.st AND c.u = a.v AND c.v = b.v WHERE a.st + 86400 <= epoch({_CLOSED}) GROUP BY a.st",
)
add("st_incremental", lambda s, d: S.incremental_triangles(_hub(s, d, 6), 2), sql.on("eventhub", "SELECT id, triangles FROM loc"))
add("st_degrees", lambda s, d: S.running_degrees(_edges(s, d, 3)), f"SELECT id, count(*)::BIGINT AS ends FROM (SELECT src AS id FROM {_EDGES} UNION ALL SELECT dst FROM {_EDGES}) GROUP BY id")


def _interval(spark, sf):
    types = [r[0] for r in tables.load(spark, sf, "events", ["event_type"]).distinct().orderBy("event_type").limit(2).collect()]
    one = lambda t: _events(spark, sf).filter(F.col("event_type") == t)
    return S.to_files(S.interval_join(one(types[0]), one(types[1]), 7200))


_T = "(SELECT list(DISTINCT event_type ORDER BY event_type) FROM events)"
add("st_interval_join", _interval, f"SELECT p.event_id AS a, q.event_id AS b FROM events p JOIN events q ON p.user_id = q.user_id AND q.ts >= p.ts AND q.ts <= p.ts + INTERVAL 7200 SECOND WHERE p.event_type = {_T}[1] AND q.event_type = {_T}[2]")
