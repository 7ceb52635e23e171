import re
from collections import defaultdict

from pyspark.sql import functions as F

from triadic.llm import mixing as M


def fill(sizes: dict) -> dict:
    """Brute force: share by weight, cap, reshare."""
    names = sorted((s for s in sizes if s is not None), key=lambda s: [ord(c) for c in s]) + [s for s in sizes if s is None]
    w = {s: M.WEIGHTS[i % 3] for i, s in enumerate(names)}
    out, open_, left = {}, set(names), float(sum(sizes.values()))
    while open_:
        rate = left / sum(w[s] for s in open_)
        over = {s for s in open_ if rate * w[s] > 3 * sizes[s]}
        if not over:
            return out | {s: rate * w[s] for s in open_}
        for s in over:
            out[s] = 3.0 * sizes[s]
            left -= out[s]
        open_ -= over
    return out


def check(rows, tolerance=0.06, least=2000):
    sizes, got, want = defaultdict(int), defaultdict(int), {}
    for r in rows:
        sizes[r.source] += r.size
        got[r.source] += r.taken
        want[r.source] = r.target
        assert 0 <= r.taken <= 3 * r.size
    ref = fill(dict(sizes))
    for s, t in ref.items():
        assert abs(want[s] - t) <= 1e-6 * max(1, t), s
        assert abs(got[s] - t) <= max(tolerance * t, least * 0.1), (s, got[s], t)


def test_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    a = M.taken(docs).collect()
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert all(r.size == len(re.findall(M.WORD, texts[r.doc_id] or "")) for r in a) and len(a) == len(texts)
    check(a, 0.1)
    again = M.taken(docs.repartition(5)).collect()
    key = lambda r: (r.doc_id, r.taken)
    assert sorted(map(key, a)) == sorted(map(key, again))


def test_skewed_sources_and_nulls(spark):
    rows = [(i, "w " * (i % 50), "big") for i in range(600)] + [(1000 + i, "w " * 40, s) for i, s in enumerate(["a", "b", None, "é", "Z"] * 8)]
    rows += [(None, "x y z", "a"), (5000, None, "a"), (5000, None, "a"), (5001, "", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("size", F.lit("clash"))
    got = M.taken(docs, block=16, shard_slots=64).collect()
    assert len(got) == len(rows)
    check(got, 0.1)


def test_small_sources_land_on_their_targets(spark):
    """A source of a few words, and one at its cap, beside one that fills many shards."""
    rows = [(i, "w " * 300, "big") for i in range(400)] + [(1000, "x " * 100, "tiny"), (1001, "y " * 700, "small")] + [(2000 + i, "z " * 64, f"s{i}") for i in range(30)]
    got = M.taken(spark.createDataFrame(rows, "doc_id long, text string, source string"), shard_slots=32).collect()
    of = {}
    for r in got:
        size, _, took = of.get(r.source, (0, 0.0, 0))
        of[r.source] = (size + r.size, r.target, took + r.taken)
    for s, (size, target, took) in of.items():
        assert abs(took - target) <= 128 and (target < 3 * size - 1 or took == 3 * size), (s, size, target, took)


def test_shards_draw_from_all_slots(spark):
    """Counts of a shard vary as draws without replacement do, and add up to each source's slots."""
    plan = spark.createDataFrame([("a", 60_000, 48_000.0), ("b", 60_000, 12_000.0), (None, 600, 600.0)], "source string, source_size long, target double")
    rows = M.slots(plan, 10, 60, 5).groupBy("shard", "source").count().collect()
    total, by = {}, {}
    for r in rows:
        total[r.source] = total.get(r.source, 0) + r["count"]
        by.setdefault(r.shard, {})[r.source] = r["count"]
    assert total == {"a": 4800, "b": 1200, None: 60} and len(by) == 101
    full = [c.get("b", 0) for s, c in by.items() if s < 101 and sum(c.values()) == 60]
    n = len(full)
    mean = sum(full) / n
    var = sum((x - mean) ** 2 for x in full) / (n - 1)
    p = 1200 / 6060
    assert abs(mean - 60 * p) < 1 and 0.6 < var / (60 * p * (1 - p)) < 1.5


def test_sums_in_ranges(spark, sf, monkeypatch):
    """Sums over sources cut into ranges equal those of one range."""
    docs = spark.createDataFrame([(i, "w " * (i % 17 + 1), None if i % 40 == 0 else f"s{i % 90}") for i in range(900)], "doc_id long, text string, source string")
    key = lambda df: sorted((r.doc_id, r.target, r.taken) for r in df.collect())
    one = key(M.taken(docs, block=4))
    monkeypatch.setattr(M, "SOURCES", 20)
    many = key(M.taken(docs, block=4))
    assert [x[::2] for x in one] == [x[::2] for x in many] and all(abs(a[1] - b[1]) < 1e-6 for a, b in zip(one, many, strict=True))


def test_empty(spark):
    assert M.taken(spark.createDataFrame([], "doc_id long, text string, source string")).count() == 0
    none = spark.createDataFrame([(1, None, "a"), (2, " ", None)], "doc_id long, text string, source string")
    assert [(r.size, r.target, r.taken) for r in M.taken(none).collect()] == [(0, 0.0, 0)] * 2


def test_permutation(spark):
    for n in (1, 2, 7, 100):
        got = [r[0] for r in spark.range(n).select(M.permuted(F.col("id"), F.lit(n).cast("long"), [3, F.lit("s")])).collect()]
        assert sorted(got) == list(range(n))
        assert n < 100 or got != list(range(n))


def test_no_python_in_plan(spark, sf):
    plan = M.taken(spark.read.parquet(f"{sf}/documents.parquet"))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Pandas" not in plan and "Arrow" not in plan
