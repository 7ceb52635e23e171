"""Texts that a polynomial modulo 2**64 can't tell apart, whatever its odd base, in every operator that hashes."""

import hashlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from triadic.llm import backoff_lm, bpe, minhash, substring_dedup, textkit, token_store


def twins(n: int, head: str = "") -> tuple[str, str]:
    """A self-similar sequence of two letters and its complement."""
    a = "".join("ab"[bin(i).count("1") % 2] for i in range(n))
    return head + a, head + a.translate(str.maketrans("ab", "ba"))


SIZES = (16, 64, 1024, 4096)
WORDS = [w for n in SIZES for head in ("", "8letters") for w in twins(n, head)]


def test_hashes_differ():
    assert len(set(textkit.words(pa.array([" ".join(WORDS)])).hash.tolist())) == len(WORDS)
    assert len(set(textkit.words(pa.array([" ".join(WORDS)])).second().tolist())) == len(WORDS)
    x = np.random.default_rng(0).integers(0, 2**63, 2, dtype=np.int64).view(np.uint64)
    for n in (64, 1024):
        pick = np.array([bin(i).count("1") % 2 for i in range(n)])
        assert textkit.grams(x[pick], n) != textkit.grams(x[1 - pick], n)


def test_grams_follow_the_words():
    h = np.random.default_rng(1).integers(0, 2**63, 60, dtype=np.int64).view(np.uint64)
    for n in (1, 2, 3, 5, 8, 20, 60):
        g = textkit.grams(h, n)
        assert len(g) == 61 - n and all(g[i] == textkit.grams(h[i : i + n].copy(), n)[0] for i in range(61 - n))
        assert len(set(g.tolist())) == 61 - n


def test_hash_depends_on_the_bytes_alone():
    texts = ["", "a", "12345678", "123456789", "x" * 255, "x" * 256, "x" * 257, "x" * 300_000, "É" * 40]
    one = textkit.words(pa.array([" ".join(texts)]), lower=True).hash
    each = np.concatenate([textkit.words(pa.array(["pad", t.upper().replace("É", "É")]), lower=True).hash[1:] for t in texts])
    assert (one == each).all() and len(set(one.tolist())) == len(texts) - 1


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(list(enumerate(WORDS)), "doc_id long, text string").coalesce(1)


def test_bpe(docs):
    got = {r.doc_id: bytes(r.decoded).decode() for r in bpe.round_trip(docs).collect()}
    assert got == dict(enumerate(WORDS))


def test_token_store(docs):
    from triadic import _tokenizer_assets
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    spaced = docs.withColumn("text", F.concat(F.lit("x "), "text", F.lit(" y")))
    got = token_store.get(token_store.write(spaced), list(range(len(WORDS))))
    assert got == {i: [*lib.encode(f"x {w} y", add_special_tokens=False).ids, 0] for i, w in enumerate(WORDS)}


def test_units_with_equal_hashes(monkeypatch):
    """Even if every unit had the same hash, each would get its own ids."""
    from triadic.llm import units

    texts = ["one two three", "two one", "three   x", "one two"]
    tell = lambda t: np.frombuffer(t.encode(), np.uint8).astype(np.uint32)
    enc = units.UnitEncoder(lambda many: (tell("".join(many)), np.ones(sum(len(t.encode()) for t in many), np.int64)), tell, most=4)
    monkeypatch.setattr(units.T, "hash_ranges", lambda data, starts, ends, lower, seed: np.zeros(len(starts), np.uint64))
    for _ in range(3):
        ids, at = enc.encode(pa.array(texts))
        assert [bytes(ids[a:b].astype(np.uint8)).decode() for a, b in zip(at[:-1], at[1:], strict=True)] == texts


def test_substring_dedup(spark):
    head = " ".join(f"w{i}" for i in range(19))
    rows = [(i, f"{head} {w}") for i, w in enumerate(WORDS)] + [(100 + i, f"{w} {head}") for i, w in enumerate(WORDS)]
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept) for r in substring_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == substring_dedup.brute_force(rows) and not any(n for _, n, _ in got.values())


def test_near_duplicates(spark):
    rows = [(i, w) for i, w in enumerate(WORDS)] + [(100 + i, f"a b {w}") for i, w in enumerate(WORDS)] + [(200 + i, f"{w} {w}") for i, w in enumerate(WORDS)]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 3, 85, rows=5).collect()}
    assert got == minhash.brute_force(rows, 3, 85) and all(c == d for d, (_, c) in got.items())


def test_language_model(docs):
    got = {r.doc_id: r.n_known for r in backoff_lm.scores(docs, F.col("doc_id") % 2 == 0, F.col("doc_id") % 2 == 1).collect()}
    assert got == {i: 2 if i % 2 == 0 else 1 for i in range(len(WORDS))}
