"""Edge streams: events replayed as edges, windows of them, and triangle counts that follow new edges.

Sinks are files keyed by query or by batch id, so a replayed batch writes what it wrote before; state is kept for windows,
dedupe and degrees only, and the growing edge set is a table.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.graph import normalise
from ..sources.staging import shared_folder

EVENT_DDL = "event_id bigint, user_id bigint, ts timestamp, event_type string, value double, props string"


def events(spark: SparkSession, path: str, files_per_batch: int | None = None) -> DataFrame:
    """The events table as a stream: ts, event_type, event_id, user_id, k."""
    have = spark.read.parquet(path).schema  # from a footer; a stream wants its schema beforehand
    reader = spark.readStream.schema(have)
    if files_per_batch:
        reader = reader.option("maxFilesPerTrigger", files_per_batch)
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if not at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory():
        reader, path = reader.option("pathGlobFilter", at.getName()), str(at.getParent())  # a stream reads folders
    return reader.parquet(path).select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", F.get_json_object("props", "$.k").cast("long").alias("k"))


def edges(ev: DataFrame) -> DataFrame:
    """ts, src, dst: user to k."""
    return ev.select("ts", (3 * F.col("user_id")).alias("src"), (3 * F.col("k") + 2).alias("dst"))


def dedupe(stream: DataFrame, horizon: str = "1 hour") -> DataFrame:
    """An edge again only after its horizon: repeats are dropped while the first one's state is kept, until the watermark has passed it by the
    horizon."""
    return stream.withWatermark("ts", horizon).dropDuplicatesWithinWatermark(["src", "dst"])


def window_graph(stream: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Distinct edges of each window, emitted when the watermark closes it: start, src, dst, n."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    g = stream.withWatermark("ts", late).groupBy(w.alias("w"), "src", "dst").agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.col("w.start").alias("start"), "src", "dst", "n")


def session_edges(ev: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """A row for each closed session of a user: user_id, start, end, n."""
    s = ev.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return s.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def triangles_by_window(window_edges: DataFrame) -> DataFrame:
    """start, triangles of a batch of closed windows, by the ranked method: the window is part of every key, and each window's degrees order
    its nodes, so its hubs don't pivot over all their neighbours."""
    e = window_edges.select("start", F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v")).distinct()
    d = e.select("start", F.explode(F.array("u", "v")).alias("id")).groupBy("start", "id").agg(F.count(F.lit(1)).alias("degree"))
    end = lambda c: d.select("start", F.col("id").alias(c), F.struct("degree", "id").alias(f"{c}_rank"))
    r = e.join(end("u"), ["start", "u"]).join(end("v"), ["start", "v"]).select("start", F.least("u_rank", "v_rank").alias("lo"), F.greatest("u_rank", "v_rank").alias("hi"))
    a, b = r.select("start", F.col("lo").alias("x"), F.col("hi").alias("y")), r.select("start", F.col("lo").alias("x"), F.col("hi").alias("z"))
    w = a.join(b, ["start", "x"]).filter(F.col("y") < F.col("z"))
    return w.join(r.select("start", F.col("lo").alias("y"), F.col("hi").alias("z")), ["start", "y", "z"]).groupBy("start").agg(F.count(F.lit(1)).alias("triangles"))


def interval_join(left: DataFrame, right: DataFrame, seconds: int, late: str = "1 hour") -> DataFrame:
    """Pairs of events of a user, the right one within so many seconds after the left one; both sides' state is bounded
    by their watermarks and the interval."""
    a = left.withWatermark("ts", late).select(F.col("user_id").alias("a_user"), F.col("event_id").alias("a"), F.col("ts").alias("a_ts"))
    b = right.withWatermark("ts", late).select(F.col("user_id").alias("b_user"), F.col("event_id").alias("b"), F.col("ts").alias("b_ts"))
    return a.join(b, F.expr(f"a_user = b_user AND b_ts >= a_ts AND b_ts <= a_ts + INTERVAL {seconds} SECONDS")).select("a", "b")


def stateful_degrees(stream: DataFrame, ttl_ms: int = 0) -> DataFrame:
    """id, degree after each batch in which the node had edges (repeats counted); with a TTL, idle nodes are forgotten."""

    def step(key: tuple, rows, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        n = (state.get[0] if state.exists else 0) + sum(len(r) for r in rows)
        state.update((n,))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        yield pd.DataFrame({"id": [key[0]], "degree": [n]})

    ends = stream.select(F.explode(F.array("src", "dst")).alias("id"))
    timeout = GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout
    return ends.groupBy("id").applyInPandasWithState(step, "id long, degree long", "n long", "update", timeout)


def to_files(stream: DataFrame, path: str | None = None, checkpoint: str | None = None) -> DataFrame:
    """Run an append stream over all there is, into Parquet, and read it back."""
    spark = stream.sparkSession
    path = path or f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint or f"{path}-checkpoint").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def to_batches(stream: DataFrame, each: Callable[[DataFrame, int, str], None], mode: str = "append", path: str | None = None) -> str:
    """Run a stream over all there is with a function of (rows, batch id, folder); returns the folder."""
    path = path or f"{shared_folder(stream.sparkSession)}/stream-{uuid.uuid4().hex}"
    q = stream.writeStream.foreachBatch(lambda df, i: each(df, i, path)).option("checkpointLocation", f"{path}-checkpoint").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return path


def windowed_triangles(stream: DataFrame, size: str = "1 day") -> DataFrame:
    """start, triangles of every closed window, written under its batch id."""
    spark = stream.sparkSession

    def each(df: DataFrame, batch: int, to: str) -> None:
        triangles_by_window(df).write.mode("overwrite").parquet(f"{to}/batch={batch}")

    to = to_batches(window_graph(stream, size), each)
    return spark.read.schema("start timestamp, triangles bigint").parquet(f"{to}/batch=*")


def _new_triangles(old: DataFrame, new: DataFrame) -> DataFrame:
    """Triangles with a new edge, each once. Starts from the new edges: the end of smaller degree lists its neighbours, and the third edge is
    looked up. A triangle found from several of its new edges counts from the least of them."""
    every = old.select("u", "v", F.lit(False).alias("new")).unionByName(new.select("u", "v", F.lit(True).alias("new")))
    arcs = every.select(F.inline(F.array(F.struct(F.col("u").alias("s"), F.col("v").alias("t"), "new"), F.struct(F.col("v").alias("s"), F.col("u").alias("t"), "new"))))
    degree = arcs.groupBy("s").agg(F.count(F.lit(1)).alias("n"))
    end = lambda c: degree.select(F.col("s").alias(c), F.col("n").alias(f"n_{c}"))
    found = new.join(end("u"), "u").join(end("v"), "v").select("u", "v", F.when(F.col("n_u") <= F.col("n_v"), F.col("u")).otherwise(F.col("v")).alias("s"))
    found = found.join(arcs.withColumnsRenamed({"t": "w", "new": "new1"}), "s").filter("w <> u and w <> v").withColumn("far", F.col("u") + F.col("v") - F.col("s"))
    found = found.withColumn("p", F.least("far", "w")).withColumn("q", F.greatest("far", "w"))
    found = found.join(every.select(F.col("u").alias("p"), F.col("v").alias("q"), F.col("new").alias("new2")), ["p", "q"])
    own, side, third = F.struct("u", "v"), F.struct(F.least("s", "w").alias("u"), F.greatest("s", "w").alias("v")), F.struct(F.col("p").alias("u"), F.col("q").alias("v"))
    first = ~(F.col("new1") & (side < own)) & ~(F.col("new2") & (third < own))
    return found.filter(first).select(F.col("u").alias("a"), F.col("v").alias("b"), F.col("w").alias("c"))


COMPACT = 16


def incremental_triangles(stream: DataFrame, compact: int = COMPACT) -> DataFrame:
    """id, triangles after all batches: each batch adds the triangles that its new edges close, under its batch id. Every ``compact``
    batches the edges so far are written as one folder, so that a batch reads few folders, however many came before."""
    spark = stream.sparkSession
    ddl = "u bigint, v bigint"

    def each(df: DataFrame, batch: int, to: str) -> None:
        known = spark.createDataFrame([], ddl)
        if batch:
            last = (batch - 1) // compact * compact
            folders = [f"{to}/edges/upto={last}"] if last else []
            known = spark.read.schema(ddl).parquet(*folders, *[f"{to}/edges/batch={b}" for b in range(last + 1 if last else 0, batch)])
        new = normalise(df).join(known, ["u", "v"], "left_anti")
        new.write.mode("overwrite").parquet(f"{to}/edges/batch={batch}")
        new = spark.read.schema(ddl).parquet(f"{to}/edges/batch={batch}")
        if batch and batch % compact == 0:
            known.unionByName(new).write.mode("overwrite").parquet(f"{to}/edges/upto={batch}")
        t = _new_triangles(known, new).select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("triangles"))
        t.write.mode("overwrite").parquet(f"{to}/deltas/batch={batch}")

    to = to_batches(stream.select("src", "dst"), each)
    return spark.read.schema("id bigint, triangles bigint").parquet(f"{to}/deltas/batch=*").groupBy("id").agg(F.sum("triangles").alias("triangles"))


def running_degrees(stream: DataFrame) -> DataFrame:
    """id, ends: edge ends of each node so far (repeats counted), by the built-in aggregation in complete mode."""
    g = stream.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("ends"))
    to = to_batches(g, lambda df, i, to: df.write.mode("overwrite").parquet(f"{to}/now"), "complete")
    return stream.sparkSession.read.schema("id bigint, ends bigint").parquet(f"{to}/now")
