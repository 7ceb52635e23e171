import random
import time

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from triadic.llm import backoff_lm as L
from triadic.llm.language_id import remainder
from triadic.llm.staging import _FREE, staged


def got(df):
    return {r.doc_id: (r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in df.collect()}


def close(a, b):
    assert a.keys() == b.keys()
    for d in a:
        assert a[d][:3] == b[d][:3] and np.allclose(a[d][3:], b[d][3:], rtol=1e-9), (d, a[d], b[d])


@pytest.mark.parametrize("share, order", [(1 / 2000, 3), (1 / 30, 4), (0.9, 2)])
def test_table(spark, sf, share, order):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text, r.train) for r in docs.select("*", (remainder(7) != 2).alias("train")).collect()]
    df = L.scores(docs.repartition(3), remainder(7) != 2, remainder(7) == 2, order=order, hot_share=share, bucket_bytes=20_000)
    close(got(df), L.Reference([r[:2] for r in rows], {r[0] for r in rows if r[2]}, order).scores())
    held = {r.doc_id: r for r in df.filter("held_out").collect()}
    assert held.keys() == {r[0] for r in rows if not r[2]}
    assert sum(r.score for r in held.values()) > sum(r.base_score for r in held.values())


def test_order_three_predicts_better_than_two(sf):
    import pyarrow.parquet as pq

    rows = list(zip(*(pq.read_table("/root/testdata/sf0.01/documents.parquet").column(c).to_pylist() for c in ("doc_id", "text")), strict=True))
    import zlib

    held = {d for d, _ in rows if zlib.crc32(str(d).encode()) % 7 == 2}
    total = {}
    for order in (2, 3):
        r = L.Reference(rows, {d for d, _ in rows} - held, order).scores()
        total[order] = sum(r[d][4] for d in held) / sum(r[d][0] for d in held)
    assert total[3] > total[2]


def small(order):
    rnd = random.Random(3)
    rows = [(i, " ".join(rnd.choice("abbcd") for _ in range(rnd.randrange(0, 9)))) for i in range(40)]
    return rows, L.Reference(rows, set(range(30)), order)


@pytest.mark.parametrize("order", [2, 3, 4])
def test_states_sum_to_one(order):
    rows, ref = small(order)
    words = [*(w.encode() for w in "abcd"), "end", "other"]
    for h in list(ref.context) + [(b"x", b"a"), (b"d", b"zz")]:
        if "end" not in h:
            assert abs(sum(ref.p(w, h) for w in words) - 1) < 1e-9


@pytest.mark.parametrize("order", [2, 3, 4])
def test_automaton_carries_its_state(order):
    """Arcs and failure arcs against the definition: all states sum to one, and stretches of any length give the same scores."""
    rows, ref = small(order)
    trie = L.Trie.of(pa.array([t for _, t in rows]), order)
    learn = np.array([i < 30 for i, _ in rows], float)
    counts = [trie.counts(k, learn) for k in range(order)]
    types = [np.bincount(trie.parent[k + 1][counts[k + 1] > 0], minlength=len(trie.word[k])) for k in range(order - 1)]
    a = L.Automaton(trie, counts, types, ref.total, ref.kinds, 0.75)
    want = [ref.scores()[i][4] for i, _ in rows]
    for stretch in (order, 5, 256):
        assert np.allclose(a.read(trie.number, trie.size, stretch), want)
    words = np.flatnonzero(trie.vocab != L.START)
    for state in range(len(a.fail)):
        p = 10 ** a.step(np.full(len(words), state), words)[1]
        unseen = 10 ** (a.fail_weight[state] if state else 0.0)
        s = a.fail[state]
        while s:
            unseen *= 10 ** a.fail_weight[s]
            s = a.fail[s]
        assert abs(p.sum() + unseen / (ref.total + ref.kinds + 1) - 1) < 1e-9 and (a.code[1:] > a.code[:-1]).all()


def test_edge_rows(spark):
    rows = [(None, "a b", "x"), (1, None, "x"), (1, "", "x"), (2, "A a\tb", None), (3, "w " * 30_000, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, learn string")
    df = L.scores(docs, F.col("doc_id") != 1, F.col("doc_id") == 1)
    r = sorted((x.doc_id or -1, x.n_tokens, x.train_tokens) for x in df.collect())
    assert r == [(-1, 3, 30_005), (1, 1, 30_005), (1, 1, 30_005), (2, 4, 30_005), (3, 30_001, 30_005)]
    assert L.scores(docs.limit(0), F.lit(True), F.lit(False)).count() == 0
    none = L.scores(docs, F.lit(False), F.lit(True)).collect()
    assert {x.train_tokens for x in none} == {0} and all(x.score == 0 and x.n_known == 0 for x in none)


def shuffled(spark):
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    files = [files.apply(i) for i in range(files.size())]
    return {f.getName(): f.length() for f in files if f.getName().startswith("shuffle_")}


def test_questions_leave_the_disk_once_answered(spark, sf, monkeypatch):
    """Seen at once when the answers are staged, before the driver may happen to collect its garbage."""
    docs, left = spark.read.parquet(f"{sf}/documents.parquet"), {}
    setting = spark.conf.get(_FREE, None)

    def watched(df, name, *args, **kw):
        before, out = shuffled(spark), staged(df, name, *args, **kw)
        for _ in range(20):
            left[name] = sum(n for f, n in shuffled(spark).items() if f not in before)
            if not left[name]:
                break
            time.sleep(0.1)
        return out

    monkeypatch.setattr(L, "staged", watched)
    df = L.scores(docs, remainder(7) != 2, remainder(7) == 2)
    assert left["counts"] == 0 and spark.conf.get(_FREE, None) == setting
    assert df.count() == docs.count()


def test_codes_of_words():
    rnd = np.random.default_rng(1)
    common, rare = (rnd.integers(0, 1 << 63, n).astype(np.uint64) for n in (3000, 3000))
    vocab = np.unique(np.concatenate((common[::2], rare)))
    for depth in (1, 2, 3):
        codes = L._codes(vocab, common, depth)
        known = np.isin(vocab, common)
        assert (common[codes[known].astype(int)] == vocab[known]).all() and (codes[~known] >= len(common)).all()
        for some in (codes, codes[:5], codes[known], codes[~known], codes[:0]):
            data = L.pack_codes(some, len(common), depth)
            assert (L.unpack_codes(data, len(common), depth) == some).all()
        often = codes[known][rnd.zipf(1.3, 20_000) % known.sum()]
        assert len(L.pack_codes(often, len(common), depth)) < 2 * len(often)  # hashes take three or four bytes each


def test_commonest_words_are_bounded(spark):
    words = spark.createDataFrame([(k, 1 + 1000 // (k + 1)) for k in range(500)], "key long, n long")
    assert L._commonest(words, 500).tolist()[:3] == [0, 1, 2] and len(L._commonest(words, 500)) == 500
    assert 0 < len(L._commonest(words, 60)) <= 60
    assert len(L._commonest(words, 0)) == len(L._commonest(words.limit(0), 9)) == 0


@pytest.mark.parametrize("data", [b"", b"ab", b"a" * 5000, bytes(range(256)) * 2])
def test_squeezed(data):
    assert L.unsqueezed(L.squeezed(data)) == data
