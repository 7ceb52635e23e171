import zlib

import numpy as np
from triadic import _tokenizer_assets as P
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from tests.llm.test_bpe import HARD
from triadic.llm import token_store as S


@pytest.fixture(scope="module")
def lib():
    return Tokenizer.from_file(P.path("byte_bpe_50k.json"))


def test_encoder_equals_library(lib):
    texts = HARD * 2 + [x + "<|endoftext|>" + y for x in HARD for y in HARD[:5]]
    flat, at = S.Encoder(P.path("byte_bpe_50k.json")).encode(pa.array(texts))
    assert [flat[a:b].tolist() for a, b in zip(at[:-1], at[1:], strict=True)] == [lib.encode(t, add_special_tokens=False).ids for t in texts]


def want(lib, rows):
    at, out = 0, {}
    for d, t in sorted(rows):
        ids = np.array([*lib.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        out[d] = (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    return out


def test_table(lib, spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in S.report(docs, shard_tokens=5000, range_bytes=50_000).collect()}
    assert got == want(lib, rows)
    store = S.write(docs, f"file://{tmp_path}/store", shard_tokens=5000)
    ids = S.get(store, [3, 77, 10**9, -5])
    assert sorted(ids) == [3, 77] and ids[3] == [*lib.encode(dict(rows)[3], add_special_tokens=False).ids, 0]


def test_edge_rows(lib, spark):
    rows = [(None, "null key", "x"), (5, "!", "x"), (5, "!", "x"), (-2, None, None), (9, "", "y")]
    got = sorted((-99 if r.doc_id is None else r.doc_id, r.start, r.n_tokens) for r in S.report(spark.createDataFrame(rows, "doc_id long, text string, keys string"), range_bytes=1 << 20).collect())
    n = len(lib.encode("null key").ids) + 1
    assert got == [(-99, 0, n), (-2, n, 1), (5, n + 1, 2), (5, n + 3, 2), (9, n + 5, 1)]
    assert S.report(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_keys_beside_a_null_key_are_found(lib, spark, tmp_path):
    rows = [(None, "null key"), (None, "another")] + [(3 * i, f"text {i}") for i in range(-2, 300)]  # more than ranges, so that the first one holds nulls and keys
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for name, size in (("one", 1 << 18), ("many", 1)):  # one shard, and one for each document
        store = S.write(docs, f"file://{tmp_path}/{name}", shard_tokens=size)
        want = {k: [*lib.encode(t, add_special_tokens=False).ids, 0] for k, t in rows[2:7] + rows[-2:]}
        assert S.get(store, [-7, 1, *want]) == want


def test_a_key_of_many_rows_and_null_keys_fill_several_ranges(spark, lib):
    rows = [(7 if i % 3 else i, f"text number {i} of the many") for i in range(900)] + [(None, f"no key {i}") for i in range(300)] + [(7, "again")] * 5
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    store = S.write(docs, range_bytes=2000)
    parts = {}
    for r in S.documents(store).collect():
        parts.setdefault(r.doc_id, set()).add(r.part)
    assert len(parts[7]) > 3 and len(parts[None]) > 3
    shards = sorted((r.part, r.shard, r.first_key, r.last_key) for r in store.select("part", "shard", "first_key", "last_key").collect())
    keys = [k for _, _, a, b in shards for k in (a, b) if k is not None]
    assert keys == sorted(keys) and all(a is None for _, _, a, _ in shards[: len(parts[None])])
    got = S.report(docs, range_bytes=2000).collect()
    crc = lambda t: zlib.crc32(np.array([*lib.encode(t, add_special_tokens=False).ids, 0], "<u4").tobytes())
    key = lambda d: (d is not None, d)
    assert sorted((key(r.doc_id), r.ids_crc32) for r in got) == sorted((key(d), crc(t)) for d, t in rows)
    by_start = sorted(got, key=lambda r: r.start)
    assert [r.start for r in by_start] == np.append(0, np.cumsum([r.n_tokens for r in by_start]))[:-1].tolist()
    assert [key(r.doc_id) for r in by_start] == sorted(key(d) for d, _ in rows)
    first = min((r for r in got if r.doc_id == 7), key=lambda r: r.start)
    assert zlib.crc32(np.array(S.get(store, [7])[7], "<u4").tobytes()) == first.ids_crc32
