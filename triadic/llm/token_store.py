"""Token ids as binary shards with a perfect-hash index, written in key order.

*File format.* A store is a folder of Parquet files (so that it can live wherever Spark writes); each row is a shard:
``part`` and ``shard`` (order), ``first_key`` and ``last_key`` (of its keys that are not null; null without any), ``n_docs``, ``n_tokens``, ``payload`` (raw ids, little-endian
unsigned 32-bit), ``doc_keys``, ``doc_lengths`` and ``n_null`` (its documents in order; null keys come first), and the shard's index: ``hash`` (a minimal perfect hash of its keys), and by hash slot ``prints``
(32-bit fingerprints of keys), ``keys`` (64-bit), ``offsets`` and ``lengths`` (in ids; 64- and 32-bit). One lookup reads one displacement,
one fingerprint and one offset, whatever the shard's size.

*Writing.* Rows are encoded in place, dealt to ranges of the key, sorted within each, and cut into shards of at most
``shard_tokens`` ids (or one document), so the shards in (part, shard) order hold the keys in ascending order. Rows that share a key (or have none)
and would fill more than a range are dealt to several by a hash of their texts.

*Encoding.* Units between cuts that the pattern always makes are encoded by the tokenizers library and kept in a bounded
cache; other texts go to the library whole (see ``units``).

Defined cases: a null or empty text has only the end id. Null keys come first, are stored, but can't be looked up. Rows with
a repeated key follow one another, ordered by a hash of the text; a lookup by the key finds the first of them. Extra columns are ignored.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import textkit as T
from .perfect_hash import PerfectHash
from .staging import buckets, staged
from .units import UnitEncoder

CACHED_UNITS = 1_000_000
SHARD = "part int, shard int, first_key long, last_key long, n_docs int, n_tokens long, payload binary, hash binary, prints binary, keys binary, offsets binary, lengths binary, doc_keys binary, doc_lengths binary, n_null int"
_SHARD = pa.schema(
    [("part", pa.int32()), ("shard", pa.int32()), ("first_key", pa.int64()), ("last_key", pa.int64()), ("n_docs", pa.int32()), ("n_tokens", pa.int64())]
    + [(c, pa.binary()) for c in ("payload", "hash", "prints", "keys", "offsets", "lengths", "doc_keys", "doc_lengths")]
    + [("n_null", pa.int32())]
)


class Encoder:
    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        # a byte-level token's string has a character for each byte; added tokens never meet the joined path
        self.width = np.zeros(self.library.get_vocab_size(), np.int64)
        for token, i in self.library.get_vocab().items():
            self.width[i] = len(token)
        self.encode = UnitEncoder(self._joined, self._alone, [t.content for t in self.library.get_added_tokens_decoder().values()], CACHED_UNITS).encode

    def _joined(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = np.concatenate([np.array(e.ids, np.int64) for e in self.library.encode_batch_fast(texts, add_special_tokens=False)])
        return ids, self.width[ids]

    def _alone(self, text: str) -> np.ndarray:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, np.uint32)


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def key_hash(keys: np.ndarray) -> np.ndarray:
    return T.mix(keys.astype(np.int64).view(np.uint64) + np.uint64(T.BASES[0]))


def make_shard(part: int, number: int, keys: list[int | None], packed: list[bytes]) -> tuple:
    length = np.array([len(b) // 4 for b in packed], np.int64)
    offset = np.append(0, np.cumsum(length))[:-1]
    k = np.array([x if x is not None else 0 for x in keys], np.int64)
    real = np.array([x is not None for x in keys], bool)
    _, first = np.unique(k[real], return_index=True)
    index = np.flatnonzero(real)[first]  # of repeated keys the first
    h = key_hash(k[index])
    ph = PerfectHash.build(h)
    slot = ph.find_many(h)
    by_slot = np.zeros(len(index), np.int64)
    by_slot[slot] = index
    prints = (key_hash(k[by_slot]) >> np.uint64(7)).astype("<u4")
    return (
        part, number, int(k[real][0]) if real.any() else None, keys[-1], len(keys), int(length.sum()), b"".join(packed), ph.to_bytes(), prints.tobytes(), k[by_slot].astype("<i8").tobytes(),
        offset[by_slot].astype("<i8").tobytes(), length[by_slot].astype("<u4").tobytes(), T.pack_ints(k[real]), T.pack_ints(length), int((~real).sum()),
    )


class Ranges:
    """Ranges of (key, tie) in ascending order, from quantiles of the keys (in which a key of many rows repeats) and the share of null
    keys, which come first."""

    def __init__(self, quantiles: list[int], null_share: float):
        n = len(quantiles) + 1
        self.nulls = max(1, round(n * null_share)) if null_share else 0
        self.cuts, times = np.unique(np.array(quantiles, np.int64), return_counts=True)
        # rows below the first cut; from each cut on, the ranges of its own key if it fills several, then those of the keys up to the next cut
        self.split = np.append(0, np.where(times > 1, times, 0))
        self.first = self.nulls + np.append(0, np.cumsum(1 + self.split))[:-1]
        self.size = self.nulls + int((1 + self.split).sum())

    def of(self, keys: np.ndarray, null: np.ndarray, tie: np.ndarray) -> np.ndarray:
        i = np.searchsorted(self.cuts, keys, "right")
        own = np.append(np.zeros(1, bool), np.ones(len(self.cuts), bool))[i] & (keys == np.append(0, self.cuts)[i]) & (self.split[i] > 0)
        place = lambda n: ((tie.view(np.uint64) ^ np.uint64(1 << 63)) >> np.uint64(32)) * n.astype(np.uint64) >> np.uint64(32)
        out = self.first[i] + np.where(own, place(self.split[i]).astype(np.int64), self.split[i])
        return np.where(null, place(np.full(len(keys), self.nulls)).astype(np.int64), out).astype(np.int32)


def _encode(path: str, end_id: int, ranges: Ranges):
    """Each row's range, and its ids with the end id, in two bytes an id where all fit: the first byte tells."""
    schema = pa.schema([("part", pa.int32()), ("doc_id", pa.int64()), ("tie", pa.int64()), ("ids", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        narrow = max(len(enc.width), end_id + 1) <= 1 << 16
        head, kind = (b"2", "<u2") if narrow else (b"4", "<u4")
        tail = np.array([end_id], kind).tobytes()
        for s in T.slices(batches, "text", 2 << 20):
            keys = s.column("doc_id")
            part = ranges.of(keys.fill_null(0).to_numpy(), keys.is_null().to_numpy(zero_copy_only=False), s.column("tie").to_numpy())
            ids, offsets = enc.encode(s.column("text"))
            raw, at = ids.astype(kind).tobytes(), (int(head) * offsets).tolist()
            packed = pa.array([head + raw[a:b] + tail for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(part), keys, s.column("tie"), packed], schema=schema)

    return run


def _write(shard_tokens: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, number, held = -1, 0, 0
        keys: list[int | None] = []
        packed: list[bytes] = []

        def flush() -> pa.RecordBatch:
            row = make_shard(part, number, keys, packed)
            return pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(row, _SHARD, strict=True)], schema=_SHARD)

        for batch in batches:
            for p, k, b in zip(batch.column("part").to_pylist(), batch.column("doc_id").to_pylist(), batch.column("ids"), strict=True):
                b = b.as_py()
                b = np.frombuffer(b, "<u2" if b[:1] == b"2" else "<u4", offset=1).astype("<u4").tobytes()
                n = len(b) // 4
                if keys and (p != part or held + n > shard_tokens):
                    yield flush()
                    number, held, keys, packed = number + 1 if p == part else 0, 0, [], []
                part = p
                keys.append(k)
                packed.append(b)
                held += n
        if keys:
            yield flush()
        T.release()

    return run


def write(docs: DataFrame, path: str | None = None, tokenizer: str | None = None, end_id: int = 0, shard_tokens: int = 1 << 18, range_bytes: int = 4 << 20) -> DataFrame:
    """Write the store and return it as read back from its files. path None: a staged folder."""
    if tokenizer is None:
        from triadic import _tokenizer_assets

        tokenizer = _tokenizer_assets.path("byte_bpe_50k.json")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tie"), F.col("text").cast("string").alias("text"))
    rows, n = buckets(rows, range_bytes, least=8)
    # the ranges come from the keys alone: texts are encoded where they are, and only their ids are dealt
    found, total, null = rows.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 10 * n), F.count(F.lit(1)), F.count_if(F.col("doc_id").isNull())).first()
    ranges = Ranges(found or [], null / max(1, total))
    ids = rows.mapInArrow(_encode(tokenizer, end_id, ranges), "part int, doc_id long, tie long, ids binary")
    dealt = ids.repartition(ranges.size, "part").sortWithinPartitions("part", F.col("doc_id").asc_nulls_first(), "tie")
    shards = dealt.mapInArrow(_write(shard_tokens), SHARD)
    if path is None:
        return staged(shards, "tokens", "zstd")
    shards.write.option("compression", "zstd").parquet(path)
    return read(docs.sparkSession, path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SHARD).parquet(path)


class Shard:
    """Keyed access to one shard row."""

    def __init__(self, row: dict):
        self.ids = np.frombuffer(row["payload"], "<u4")
        self.hash = PerfectHash.from_bytes(row["hash"])
        self.prints, self.keys = np.frombuffer(row["prints"], "<u4"), np.frombuffer(row["keys"], "<i8")
        self.offsets, self.lengths = np.frombuffer(row["offsets"], "<i8"), np.frombuffer(row["lengths"], "<u4")

    def get(self, key: int) -> np.ndarray | None:
        """The ids of a key, or None; a key of no document fails the fingerprint or, rarely, the stored key."""
        if not len(self.keys):
            return None
        h = key_hash(np.array([key]))
        s = int(self.hash.find_many(h)[0])
        if self.prints[s] != np.uint32(int(h[0]) >> 7 & 0xFFFFFFFF) or self.keys[s] != key:
            return None
        return self.ids[self.offsets[s] : self.offsets[s] + self.lengths[s]]


def get(store: DataFrame, keys: list[int]) -> dict[int, list[int]]:
    """Ids of a few keys; only shards whose range can hold one are read."""
    if not keys:
        return {}
    can = F.lit(False)
    for k in keys:
        can = can | ((F.col("first_key") <= k) & (F.col("last_key") >= k))
    out: dict[int, list[int]] = {}
    for row in store.filter(can).orderBy("part", "shard").toLocalIterator():
        s = Shard(row.asDict())
        for k in keys:
            if k not in out and (ids := s.get(k)) is not None:
                out[k] = ids.tolist()
    return out


def starts(store: DataFrame) -> DataFrame:
    """part, shard, start: ids before each shard. Sums go over parts, then within a part: no task reads all shards."""
    sizes = store.select("part", "shard", "n_tokens")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = sizes.groupBy("part").agg(F.sum("n_tokens").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("part").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    return sizes.withColumn("at", F.coalesce(F.sum("n_tokens").over(within), F.lit(0))).join(parts, "part").select("part", "shard", (F.col("base") + F.col("at")).alias("start"))


def documents(store: DataFrame) -> DataFrame:
    """part, shard, doc_id, at (ids before it in the shard), n_tokens, ids_crc32: read from the payloads, each keyed
    document through the shard's index; documents that keys don't reach (null or repeated) by their place."""
    schema = pa.schema([("part", pa.int32()), ("shard", pa.int32()), ("doc_id", pa.int64()), ("at", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                s = Shard(row)
                keys, n = T.unpack_ints(row["doc_keys"]), T.unpack_ints(row["doc_lengths"])
                at = np.append(0, np.cumsum(n))[:-1]
                if len(keys):
                    h = key_hash(keys)
                    slot = s.hash.find_many(h)
                    first = np.append(True, keys[1:] != keys[:-1])
                    keyed = row["n_null"] + np.flatnonzero(first)
                    if not ((s.prints[slot] == (h >> np.uint64(7)).astype(np.uint32)) & (s.keys[slot] == keys)).all():
                        raise ValueError(f"shard {row['part']}/{row['shard']}: the index does not fit its keys")
                    at[keyed], n[keyed] = s.offsets[slot[first]], s.lengths[slot[first]]
                found: list[int | None] = [None] * row["n_null"] + keys.tolist()
                crc = [zlib.crc32(s.ids[a : a + k]) for a, k in zip(at.tolist(), n.tolist(), strict=True)]
                m = len(found)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([row["part"]] * m, pa.int32()), pa.array([row["shard"]] * m, pa.int32()), pa.array(found, pa.int64()), pa.array(at, pa.int64()), pa.array(n, pa.int64()), pa.array(crc, pa.int64())], schema=schema)

    return store.mapInArrow(run, "part int, shard int, doc_id long, at long, n_tokens long, ids_crc32 long")


def report(docs: DataFrame, **options) -> DataFrame:
    """Write, read back, and describe: doc_id, start, n_tokens, ids_crc32."""
    store = write(docs, **options)
    return documents(store).join(starts(store), ["part", "shard"]).select("doc_id", (F.col("start") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")
