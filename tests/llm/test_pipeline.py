from collections import Counter, defaultdict

import tiktoken

import corpus_pipeline as P
from tests.llm.test_mixing import check
from triadic.llm import bpe, language_id, minhash, substring_dedup
from triadic.llm.staging import staged


def rows(df):
    return {r.doc_id: r for r in df.collect()}


def test_stages_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    steps = dict(P.STAGES)
    assert list(steps) == ["language_id", "near_dedup", "substring_dedup", "mixing", "byte_bpe"]
    # language: the network's own answers, row by row
    net = language_id.train(docs, language_id.remainder(4) != 2)
    one = staged(steps["language_id"](spark, docs, sf), "t")
    assert one.columns == docs.columns
    want = set()
    for r in docs.collect():
        if r.text and language_id._LETTER.search(r.text) and net.document_scores([r.text.encode()])[0].max() >= P.LEAST_SCORE:
            want.add(r.doc_id)
    assert rows(one).keys() == want and len(want) > 190
    # near-duplicates
    two = staged(steps["near_dedup"](spark, one, sf), "t")
    ref = minhash.brute_force([(r.doc_id, r.text) for r in one.collect()], 5, 80)
    assert two.columns == docs.columns and rows(two).keys() == {d for d, (_, c) in ref.items() if c == d}
    # repeated passages
    three = staged(steps["substring_dedup"](spark, two, sf), "t")
    before = {r.doc_id: r.text for r in two.collect()}
    ref = substring_dedup.brute_force(list(before.items()))
    want = {d: (before[d] if not gone else kept) for d, (n, gone, kept) in ref.items() if not gone or gone < n}
    assert three.columns == docs.columns and {d: r.text for d, r in rows(three).items()} == want
    assert all(r.n_chars == len(r.text) for r in three.collect())
    # mixture: words per source near the targets, no document more than three times, words only from the document
    four = staged(steps["mixing"](spark, three, sf), "t")
    assert four.columns == docs.columns
    words, times = Counter(), Counter()
    for r in four.collect():
        times[r.doc_id] += 1
        words[r.doc_id] += len(r.text.split())
        assert not Counter(r.text.split()) - Counter(want[r.doc_id].split())
    assert max(times.values()) <= 3
    from triadic.llm.mixing import taken

    got = taken(three).collect()
    assert {r.doc_id: r.taken for r in got if r.taken} == dict(words)
    check(got, 0.12)
    # tokens
    path, pattern = bpe.public()
    ranks = {b: i for i, b in enumerate(bpe.load(path, pattern).bytes_of) if b}
    lib = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    a, b = defaultdict(list), defaultdict(list)
    for r in four.collect():
        a[r.doc_id].append(lib.encode_ordinary(r.text))
    for r in steps["byte_bpe"](spark, four, sf).collect():
        b[r.doc_id].append(r.ids)
        assert r.round_trip and r.n_tokens == len(r.ids)
    assert {k: sorted(v) for k, v in a.items()} == {k: sorted(v) for k, v in b.items()}


def test_edge_rows(spark, sf):
    t = "the end of the day and the start of another one "
    data = [(None, t * 3, "en", "a", 1), (1, None, None, None, None), (1, "", "en", "a", 0), (2, t, None, "b", 5), (3, "123", "en", "b", 3)] + [(9 + i, f"{t}{i} more of these words", "en", "a", 9) for i in range(30)]
    docs = spark.createDataFrame(data, "doc_id long, text string, lang string, source string, n_chars long")
    for frame in (docs, docs.limit(0)):
        out = frame
        for name, stage in P.STAGES:
            out = staged(stage(spark, out, sf), name)
        assert (out.count() > 0) == (frame is docs)


def test_near_dedup_counts_rows(spark, sf):
    """Of a group one row stays, whether its rows share a doc_id, have none, or stand beside another document of that id."""
    words = lambda k: " ".join(f"{k}{i}" for i in range(60))
    rows = [(5, words("a")), (5, words("a")), (3, words("a") + " end"), (None, words("a")), (3, words("b")), (None, words("c")), (None, words("c")), (8, None), (8, None), (9, "")]
    docs = spark.createDataFrame([(d, t, "en", "s", 0) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = sorted((r.doc_id or -1, (r.text or "")[:2], len(r.text or "")) for r in dict(P.STAGES)["near_dedup"](spark, docs, sf).collect())
    assert kept == sorted([(3, "a0", len(words("a") + " end")), (3, "b0", len(words("b"))), (-1, "c0", len(words("c"))), (8, "", 0), (8, "", 0), (9, "", 0)])
