import numpy as np
from pyspark.sql import functions as F

from triadic.llm import language_id as L


def test_gradients_match_differences():
    rnd = np.random.default_rng(0)
    net = L.Network.fresh(["a", "b", "c"], 3, 6, rnd)
    for d in (net.forth, net.back):
        d.emb, d.gates, d.cand = (x.astype(np.float64) for x in (d.emb, d.gates, d.cand))
    net.out = rnd.standard_normal(net.out.shape) * 0.5
    x, y = rnd.integers(0, 5, (6, 4)), np.array([0, 1, 2, 1])
    x[4:, 1] = 256
    _, grads = net.step(x, y)
    for p, g in zip(net.params(), grads, strict=True):
        for _ in range(6):
            at = tuple(rnd.integers(0, n) for n in p.shape) if p.shape[0] != 257 else (int(rnd.integers(0, 5)), int(rnd.integers(0, p.shape[1])))
            keep, e = p[at], 1e-3
            p[at] = keep + e
            hi = net.step(x, y)[0]
            p[at] = keep - e
            lo = net.step(x, y)[0]
            p[at] = keep
            assert abs((hi - lo) / (2 * e) - g[at]) < 2e-3


def test_windows_pool_to_the_mean_of_all_positions():
    net = L.Network.fresh(["a", "b"], 4, 16, np.random.default_rng(1))
    net.out += np.random.default_rng(2).standard_normal(net.out.shape).astype(np.float32)
    texts = [bytes(np.random.default_rng(i).integers(0, 256, n, dtype=np.uint8)) for i, n in enumerate((1, 15, 16, 17, 400))]
    got = net.document_scores(texts, batch=3)
    for t, g in zip(texts, got, strict=True):
        parts = [net.labels(np.frombuffer(t[i : i + 16], np.uint8).astype(np.int64)[:, None])[:, 0] for i in range(0, len(t), 16)]
        assert np.allclose(np.concatenate(parts).mean(axis=0), g, atol=1e-5)


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    net = L.train(docs, L.remainder(4) != 2)
    rows = L.predict(docs.filter(L.remainder(4) == 2), net).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(rows) > 200 and np.mean([r.lang_pred == r.lang for r in rows]) >= 0.97
    assert all(0 <= r.score <= 1 for r in rows)


def test_edge_rows(spark):
    rows = [(None, "the and of the", "en", 1), (1, None, "en", 1), (1, None, "en", 1), (2, "123 !", None, None), (3, "", None, 2), (4, "der die und " * 2000, "de", 2)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score int")
    net = L.fit([(b"the and of the", "en"), (b"der die und", "de")], steps=30)
    got = {r.doc_id: (r.lang_pred, r.score) for r in L.predict(docs, net).collect()}
    assert [got[k][0] for k in (1, 2, 3)] == ["und"] * 3 and got[4][0] == "de" and got[1][1] == 0
    assert {r.lang_pred for r in L.predict(docs, None).collect()} == {"und"}
    assert L.train(docs.limit(0), L.remainder(4) != 2) is None
    assert L.predict(docs.limit(0), net).count() == 0


def test_more_than_64_languages_are_learned(spark):
    docs = spark.createDataFrame([(3 * i + j, f"word{j} of language {i:02}", f"l{i:02}") for i in range(70) for j in range(3)], "doc_id long, text string, lang string")
    assert L.train(docs, F.lit(True), per_language=2, steps=1).languages == [f"l{i:02}" for i in range(70)]


def test_copies_and_null_ids_in_the_sample(spark, monkeypatch):
    monkeypatch.setattr(L, "fit", lambda samples, **options: sorted(samples))
    rows = [(7, "a text of many copies", "a")] * 200 + [(1, "abcdef", "a"), (None, "one", "b"), (None, "two", "b"), (None, "two", "b"), (9, "no label", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    assert L.train(docs, F.lit(True), per_language=2) == [(b"a text of many copies", "a"), (b"abcdef", "a"), (b"one", "b"), (b"two", "b")]


def test_windows_come_from_the_whole_text(spark, monkeypatch):
    monkeypatch.setattr(L, "fit", lambda samples, **options: sorted(samples))
    text = "".join(f"{i:08}" for i in range(9000)) + " letters"
    docs = spark.createDataFrame([(1, text, "a")], "doc_id long, text string, lang string")
    got = [int(p[:8]) for p, _ in L.train(docs, F.lit(True), windows=40)]
    assert len(set(got)) == 40 and min(got) < 1800 and max(got) > 7200 and got == [int(p[:8]) for p, _ in L.train(docs, F.lit(True), windows=40)]
