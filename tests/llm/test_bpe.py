import base64
import random

import numpy as np
import pyarrow as pa
import pytest
import tiktoken

from triadic.llm import bpe as B
from triadic.llm.perfect_hash import PerfectHash

HARD = ["", "a", "  ", "a  b", "a \n b", "x\n\n  y", "x\n ", " x", "don't we'LL I'm", "日本語 テキスト", "\x1c \x1d a", "a  b", "🙂🙂", "a" * 3000, "ab" * 2000, "1234567 890", "\t\t a\r\n b", " \n", "é" * 50 + " ", "<|endoftext|> x"]


@pytest.fixture(scope="module")
def pair():
    path, pattern = B.public()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    return B.load(path, pattern), tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def test_equals_library(pair):
    own, lib = pair
    rnd = random.Random(3)
    texts = HARD + ["".join(rnd.choice("ab \n\t'é1.— \x85s") for _ in range(rnd.randrange(60))) for _ in range(3000)]
    flat, at = own.encode(pa.array(texts))
    for t, a, b in zip(texts, at[:-1], at[1:], strict=True):
        ids = flat[a:b].tolist()
        assert ids == lib.encode_ordinary(t), repr(t)
        assert own.decode(ids) == t.encode()


def test_table(pair, spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    rows = B.decode(B.encode(docs)).collect()
    both = B.round_trip(docs, carry=("lang",)).collect()
    assert len(rows) == len(both) == len(texts)
    for r in rows + both:
        assert r.ids == pair[1].encode_ordinary(texts[r.doc_id]) and bytes(r.decoded).decode() == texts[r.doc_id]


def test_edge_rows(spark):
    docs = spark.createDataFrame([(None, None, 1), (1, "", 2), (1, "", 2), (2, "hi there", None)], "doc_id long, text string, ids int")
    got = sorted((r.doc_id or 0, len(r.ids), bytes(r.decoded)) for r in B.decode(B.encode(docs)).collect())
    assert got == [(0, 0, b""), (1, 0, b""), (1, 0, b""), (2, 2, b"hi there")]
    assert B.encode(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_perfect_hash():
    rnd = np.random.default_rng(2)
    for n in (0, 1, 2, 3, 10, 1000, 20000):
        keys = np.unique(rnd.integers(0, 2**64, n, dtype=np.uint64))
        ph = PerfectHash.from_bytes(PerfectHash.build(keys).to_bytes())
        assert sorted(ph.find_many(keys).tolist()) == list(range(len(keys)))
        assert [ph.find(int(k)) for k in keys[:50]] == ph.find_many(keys[:50]).tolist()
