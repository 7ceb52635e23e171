import random

from pyspark.sql import functions as F

from triadic.llm import substring_dedup as S


def rows_of(df):
    return {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in df.collect()}


def test_brute_force_on_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = S.brute_force([(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()])
    for period in (7, 13):
        assert rows_of(S.remove_repeats(docs, period=period, bucket_bytes=50_000)) == want


def test_covers_hold_every_difference():
    for v, d in S.COVERS.items():
        assert {(a - b) % v for a in d for b in d} == set(range(v))


def test_random_overlaps(spark):
    rnd = random.Random(5)
    base = [rnd.choice("abcdefgh") * rnd.randint(1, 3) for _ in range(400)]
    rows = []
    for i in range(60):
        a = rnd.randrange(0, 380)
        rows.append((i * 7 - 50, rnd.choice([" ", "\n", "\t "]).join(["x%d" % rnd.randrange(50) for _ in range(rnd.randrange(30))] + base[a : a + rnd.randrange(10, 60)])))
    rows += [(1000, "same " * 100), (1001, "same " * 30), (1002, ""), (1003, None), (1004, "é x " * 25)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert rows_of(S.remove_repeats(docs, bucket_bytes=1000)) == S.brute_force(rows)


def test_edge_rows(spark):
    t = " ".join(f"w{i}" for i in range(25))
    rows = [(None, t, "k"), (None, t, "k"), (5, t, None), (5, t, "k"), (9, t, "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, marks string")
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.n_removed) for r in S.remove_repeats(docs).collect())
    assert got == [(-1, 0), (-1, 0), (5, 0), (5, 0), (9, 25)]
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert S.remove_repeats(empty).count() == 0
    assert S.remove_repeats(docs.withColumn("text", F.lit(None).cast("string"))).filter("kept <> ''").count() == 0
