import pandas as pd

from triadic.operators import pivot
from triadic.operators.graph import Graph
from triadic.streaming import edges as S


def written(spark, at, frames):
    """A stream that reads one file a batch, in order."""
    for i, rows in enumerate(frames):
        df = spark.createDataFrame(pd.DataFrame(rows, columns=["ts", "src", "dst"]).assign(ts=lambda d: pd.to_datetime(d.ts)))
        df.coalesce(1).write.mode("append").parquet(at)
        import time

        time.sleep(1.1 if i + 1 < len(frames) else 0)  # files are taken by their times
    return spark.readStream.schema("ts timestamp, src long, dst long").option("maxFilesPerTrigger", 1).parquet(at)


def test_triangles_follow_new_edges(spark, tmp_path):
    frames = [[("2024-01-01 00:00", 1, 2), ("2024-01-01 00:01", 2, 3)], [("2024-01-01 01:00", 1, 3), ("2024-01-01 01:01", 2, 1), ("2024-01-01 01:02", 3, 4)], [("2024-01-01 02:00", 1, 4), ("2024-01-01 02:01", 2, 4)]]
    stream = written(spark, f"file://{tmp_path}/in", frames)
    got = {r.id: r.triangles for r in S.incremental_triangles(stream, 1).collect()}
    raw = spark.createDataFrame([r[1:] for f in frames for r in f], "src long, dst long")
    assert got == {r.id: r.triangles for r in pivot.local_triangles(Graph.of(raw)).collect()}


def test_increments_on_random_batches(spark, tmp_path):
    import random

    rnd = random.Random(6)
    frames = [[("2024-01-01 00:00", rnd.randrange(12), rnd.randrange(12)) for _ in range(14)] for _ in range(5)]
    got = {r.id: r.triangles for r in S.incremental_triangles(written(spark, f"file://{tmp_path}/in", frames), 2).collect()}
    raw = spark.createDataFrame([r[1:] for f in frames for r in f], "src long, dst long")
    assert got == {r.id: r.triangles for r in pivot.local_triangles(Graph.of(raw)).collect()}


def test_dedupe_lets_an_edge_pass_again_after_its_horizon(spark, tmp_path):
    frames = [[("2024-01-01 00:00", 1, 2), ("2024-01-01 00:10", 1, 2), ("2024-01-05 00:00", 3, 4)], [("2024-01-05 00:30", 3, 4), ("2024-01-09 00:00", 5, 6)], [("2024-01-20 00:00", 1, 2), ("2024-01-20 00:00", 5, 6)]]
    out = S.to_files(S.dedupe(written(spark, f"file://{tmp_path}/in", frames)).select("src", "dst"))
    assert {(r.src, r.dst): r["count"] for r in out.groupBy("src", "dst").count().collect()} == {(1, 2): 2, (3, 4): 1, (5, 6): 1}


def test_late_rows_are_dropped_and_restart_adds_nothing(spark, tmp_path):
    frames = [[("2024-01-05 00:00", 1, 2)], [("2024-01-05 01:00", 1, 3)], [("2024-01-01 00:00", 5, 6), ("2024-01-09 00:00", 7, 8)], [("2024-01-12 00:00", 7, 8)]]
    # a batch drops what is behind the watermark with which the batch before it ran
    at = f"file://{tmp_path}"
    stream = written(spark, f"{at}/in", frames)
    out = S.to_files(S.window_graph(stream, "1 day"), f"{at}/out", f"{at}/cp")
    rows = {(r.src, r.dst) for r in out.collect()}
    assert (1, 2) in rows and (1, 3) in rows and (5, 6) not in rows
    n = out.count()
    stream = spark.readStream.schema("ts timestamp, src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{at}/in")
    assert S.to_files(S.window_graph(stream, "1 day"), f"{at}/out", f"{at}/cp").count() == n


def test_stateful_degrees(spark, tmp_path):
    stream = written(spark, f"file://{tmp_path}/in", [[("2024-01-01 00:00", 1, 2), ("2024-01-01 00:00", 1, 3)], [("2024-01-01 01:00", 1, 4)]])
    last: dict[int, int] = {}
    S.to_batches(S.stateful_degrees(stream.select("src", "dst")), lambda df, i, to: last.update({r.id: r.degree for r in df.collect()}), "update")
    assert last == {1: 3, 2: 1, 3: 1, 4: 1}
