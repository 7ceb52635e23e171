"""Triangles by part triples: nodes hashed to rho parts, a subgraph for every three parts, any counter on each."""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations, groupby
from math import ceil, comb, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import FACTOR, MODULUS, OFFSET, Graph, affine, degrees, rank_edges
from .kernels import KERNELS
from .pivot import local_triangles

Kernel = Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]
MAX_GROUP = 50_000_000
TASK_EDGES = 3_000_000  # six copies of sf0.1 hold about 2.7 million in a triple of six parts
MAX_PARTS = 96
WAVE_ROWS = 8_000_000


def node_part(x: Column, rho: int, hash: str = "affine", seed: int = 0) -> Column:
    h = affine(x, seed) if hash == "affine" else F.xxhash64(x, F.lit(seed))
    return F.pmod(h, F.lit(rho)).cast("int")


def part_of(x: np.ndarray, rho: int, seed: int = 0) -> np.ndarray:
    """The affine parts of ids in arrays: what a task needs so that parts aren't shuffled with the edges."""
    a, b = (FACTOR + 2 * seed * 40503) % MODULUS or 1, (OFFSET + seed * 7919) % MODULUS
    return ((x % MODULUS) * a + b) % MODULUS % rho


def balanced_parts(g: Graph, rho: int, hubs: int = 1024) -> DataFrame:
    """id, part: the ``hubs`` nodes of highest degree dealt in turn, all others hashed."""
    from pyspark.sql.window import Window

    top = g.degrees.orderBy(F.col("degree").desc(), "id").limit(hubs)
    top = top.withColumn("part", F.pmod(F.row_number().over(Window.orderBy(F.col("degree").desc(), "id")) - 1, F.lit(rho)).cast("int")).select("id", "part")
    return g.degrees.select("id").join(F.broadcast(top), "id", "left").select("id", F.coalesce("part", node_part(F.col("id"), rho)).alias("part"))


def packed(a: Column, b: Column, c: Column, rho: int) -> Column:
    s = F.array_sort(F.array(a.cast("long"), b.cast("long"), c.cast("long")))
    return (s[0] * rho + s[1]) * rho + s[2]


def triples_for(i: Column, j: Column, rho: int) -> Column:
    """The packed triples that hold parts i and j: rho - 2 of them if they differ, C(rho - 1, 2) if not."""
    parts = F.sequence(F.lit(0), F.lit(rho - 1))
    two = F.transform(F.filter(parts, lambda c: (c != i) & (c != j)), lambda c: packed(i, j, c, rho))
    one = F.flatten(F.transform(F.filter(parts, lambda b: b != i), lambda b: F.transform(F.filter(parts, lambda c: (c > b) & (c != i)), lambda c: packed(i, b, c, rho))))
    return F.when(i == j, one).otherwise(two)


def unpacked(key: Column, rho: int) -> list[Column]:
    k = key.cast("long")
    return [F.floor(k / (rho * rho)).cast("int").alias("a"), F.pmod(F.floor(k / rho), F.lit(rho)).cast("int").alias("b"), F.pmod(k, F.lit(rho)).cast("int").alias("c")]


def with_parts(edges: DataFrame, rho: int, hash: str = "affine", seed: int = 0, parts: DataFrame | None = None) -> DataFrame:
    """The columns of edges (u, v and others), pu, pv."""
    if parts is None:
        return edges.select("*", node_part(F.col("u"), rho, hash, seed).alias("pu"), node_part(F.col("v"), rho, hash, seed).alias("pv"))
    p = parts
    return edges.join(p.select(F.col("id").alias("u"), F.col("part").alias("pu")), "u").join(p.select(F.col("id").alias("v"), F.col("part").alias("pv")), "v")


def triples_of_pairs(spark: SparkSession, rho: int, only: list[int] | None = None) -> DataFrame:
    """i, j, keys: for each of the rho squared pairs of parts the packed triples that hold it (of those in ``only``, if given)."""
    pairs = spark.range(rho * rho, numPartitions=1).select(F.floor(F.col("id") / rho).cast("int").alias("i"), F.pmod("id", F.lit(rho)).cast("int").alias("j"))
    keys = triples_for(F.col("i"), F.col("j"), rho)
    if only is not None:
        keys = F.array_intersect(keys, F.array(*[F.lit(k) for k in only]).cast("array<bigint>"))
    return pairs.select("i", "j", keys.alias("keys"))


def expand(parted: DataFrame, rho: int, carry: tuple[str, ...] = ("u", "v"), only: list[int] | None = None) -> DataFrame:
    """key and the columns to carry: a row for each triple that holds the edge; about 1.5 rho rows an edge. Keys follow from the
    parts alone, so they come from a broadcast table of rho squared rows."""
    table = triples_of_pairs(parted.sparkSession, rho, only)
    return parted.join(F.broadcast(table), (F.col("pu") == F.col("i")) & (F.col("pv") == F.col("j"))).select(F.explode("keys").alias("key"), *carry)


def part_subgraph(g: Graph, rho: int, a: int, b: int, c: int) -> DataFrame:
    p = with_parts(g.edges, rho)
    return p.filter(F.col("pu").isin(a, b, c) & F.col("pv").isin(a, b, c)).select("u", "v")


def multiplicity(px: int, py: int, pz: int, rho: int) -> int:
    """In how many triples a triangle with these parts lies."""
    distinct = len({px, py, pz})
    return {3: 1, 2: rho - 2, 1: comb(rho - 1, 2)}[distinct]


def multiplicity_long(x: int, rho: int) -> int:
    """The one-part case by the place of the part among the three: a check on the closed form."""
    return comb(x, 2) + x * (rho - x - 1) + comb(rho - x - 1, 2)


def _least_triple(parts: np.ndarray, rho: int) -> np.ndarray:
    """The least packed triple that holds each row of three parts."""
    out = np.empty(len(parts), np.int64)
    s = np.sort(parts, axis=1)
    seen, inverse = np.unique(s, axis=0, return_inverse=True)
    keys = []
    for row in seen.tolist():
        have = set(row)
        keys.append(min((a * rho + b) * rho + c for a, b, c in combinations(range(rho), 3) if have <= {a, b, c}))
    out[:] = np.array(keys, np.int64)[inverse.ravel()] if len(keys) else 0
    return out


_COUNTS = pa.schema([("id", pa.int64()), ("t3", pa.int64()), ("t2", pa.int64()), ("t1", pa.int64())])


def triangle_kernel(rho: int, kernel: Kernel, first_only: bool = False, max_group: int = MAX_GROUP, seed: int = 0):
    """For applyInArrow: the edges of a triple -> id, t3, t2, t1, the node's triangles there by their distinct parts. Edges without
    pu and pv have affine parts."""

    def run(table: pa.Table) -> pa.Table:
        if table.num_rows > max_group:
            raise ValueError(f"a triple holds {table.num_rows} edges, more than {max_group}: raise rho")
        u, v = table.column("u").to_numpy(), table.column("v").to_numpy()
        x, y, z = kernel(u, v)
        if not len(x):
            return _COUNTS.empty_table()
        ids, first = np.unique(np.concatenate([u, v]), return_index=True)
        if "pu" in table.column_names:
            part = np.concatenate([table.column("pu").to_numpy(), table.column("pv").to_numpy()])[first]
        else:
            part = part_of(ids, rho, seed)
        corner = np.searchsorted(ids, np.stack([x, y, z], 1))
        p = part[corner]
        if first_only:
            keep = _least_triple(p, rho) == table.column("key")[0].as_py()
            corner, p = corner[keep], p[keep]
        s = np.sort(p, axis=1)
        distinct = 1 + (s[:, 1] != s[:, 0]).astype(int) + (s[:, 2] != s[:, 1]).astype(int)
        n = {d: np.bincount(corner[distinct == d].ravel(), minlength=len(ids)) for d in (1, 2, 3)}
        hit = np.flatnonzero(n[1] + n[2] + n[3])
        return pa.Table.from_arrays([pa.array(ids[hit]), *(pa.array(n[d][hit]) for d in (3, 2, 1))], schema=_COUNTS)

    return run


_COUNTS_DDL = "id long, t3 long, t2 long, t1 long"


def _counts(g: Graph, rho: int, kernel: str | Kernel, first_only: bool = False, hash: str = "affine", seed: int = 0, parts: DataFrame | None = None) -> DataFrame:
    if rho < 3:
        raise ValueError("rho must be 3 or more: there is no triple of fewer parts")
    if kernel == "sql":
        return _counts_sql(g, rho, hash, seed, parts)
    k = KERNELS[kernel] if isinstance(kernel, str) else kernel
    carry = ("u", "v") if hash == "affine" and parts is None else ("u", "v", "pu", "pv")
    e = expand(with_parts(g.edges, rho, hash, seed, parts), rho, carry)
    return e.groupBy("key").applyInArrow(triangle_kernel(rho, k, first_only, seed=seed), _COUNTS_DDL)


def roles(edges: DataFrame) -> tuple[DataFrame, list[DataFrame]]:
    """(lo, hi, hi_deg, lo_gives, n, lists, closes; what was staged for it) of ranked edges with a role in the search from the shorter list. A triangle
    is sought from the edge of its two lower corners: the end with fewer larger neighbours gives these (n of them) and the edges of the other
    end close them, so candidates are the sum of the lesser lengths. ``lists``: hi is in a list that is given; ``closes``: hi is in such a list
    as any edge's."""
    from ..sources.staging import stage

    ranked = stage(rank_edges(edges, degrees(edges), strategy="shuffle_hash").select("lo", "hi", "hi_deg"), compression="zstd", free=True)
    out = ranked.groupBy("lo").agg(F.count(F.lit(1)).alias("n"))
    r = ranked.join(out.withColumnRenamed("n", "lo_n").hint("shuffle_hash"), "lo")
    r = r.join(out.select(F.col("lo").alias("hi"), F.col("n").alias("hi_n")).hint("shuffle_hash"), "hi", "left")
    lesser = F.least(F.col("lo_n") - 1, F.coalesce("hi_n", F.lit(0)))  # lo's list has hi itself, which closes nothing
    r = r.select("lo", "hi", "hi_deg", (F.col("lo_n") - 1 <= F.coalesce("hi_n", F.lit(0))).alias("lo_gives"), lesser.alias("n"))
    r = stage(r, compression="zstd", free=True)
    givers = r.filter("n > 0").select(F.when(F.col("lo_gives"), F.col("lo")).otherwise(F.col("hi")).alias("lo")).distinct()
    r2 = r.join(givers.withColumn("lists", F.lit(True)).hint("shuffle_hash"), "lo", "left").withColumn("lists", F.coalesce("lists", F.lit(False)))
    r2 = stage(r2, compression="zstd", free=True)
    tops = r2.filter("lists").select("hi").distinct().withColumn("closes", F.lit(True))
    r3 = r2.join(tops.hint("shuffle_hash"), "hi", "left").withColumn("closes", F.coalesce("closes", F.lit(False)))
    return r3.filter("n > 0 or lists or closes"), [ranked, r, r2]


def _counts_sql(g: Graph, rho: int, hash: str = "affine", seed: int = 0, parts: DataFrame | None = None) -> DataFrame:
    """The ranked joins with the triple in every key: no Python, and groups may spill. Edges point to the end of higher degree (in the
    whole graph), and of an edge's ends the one with the shorter list of larger neighbours gives it, so neither a hub nor a node of many
    neighbours pairs them all. Triples come in waves that join about as many rows as there are edges (``WAVE_ROWS`` at least); where there are
    several, what a wave shuffled is deleted once its counts are staged."""
    from functools import reduce

    from ..sources.staging import stage, unstage

    edges = stage(g.edges, compression="zstd", free=True)
    m = edges.count()
    e, before = roles(edges)
    e = with_parts(e.select("*", F.col("lo").alias("u"), F.col("hi").alias("v")), rho, hash, seed, parts).drop("u", "v")
    stored = stage(e.repartition("pu", "pv"), partition_by=["pu", "pv"], compression="zstd", free=True)
    for x in (edges, *before):
        unstage(x)
    roles_of = [F.sum(F.col("n") + (F.col("n") > 0).cast("long") + F.col("lists").cast("long") + F.col("closes").cast("long")).alias("rows")]
    loads = stored.groupBy("pu", "pv").agg(*roles_of).collect()  # rho squared rows at most
    rows = sum(r["rows"] * (comb(rho - 1, 2) if r["pu"] == r["pv"] else rho - 2) for r in loads)
    waves = wave_triples(rho, max(1, min(comb(rho, 3), ceil(rows / max(m, WAVE_ROWS)))))
    counts = [_wave_sql(stored, rho, mine) for mine in waves]
    if len(counts) > 1:
        counts = [stage(c, compression="zstd", free=True) for c in counts]
        unstage(stored)
    return reduce(DataFrame.unionByName, counts)


def _wave_sql(stored: DataFrame, rho: int, mine: list[tuple[int, int, int]]) -> DataFrame:
    keys = [(a * rho + b) * rho + c for a, b, c in mine]
    some = wave_edges(stored, mine, "pu", "pv", True)
    give, take = (F.when(F.col("lo_gives"), F.col(a)).otherwise(F.col(b)) for a, b in (("lo", "hi"), ("hi", "lo")))
    ask = some.filter("n > 0").select(give.alias("giver"), take.alias("taker"), F.when(F.col("lo_gives"), F.col("hi_deg")).alias("deg"), "pu", "pv")
    ask = expand(ask, rho, ("giver", "taker", "deg", "pu", "pv"), keys)
    of = some.filter("lists").select(F.col("lo").alias("giver"), F.col("hi").alias("z"), F.col("hi_deg").alias("z_deg"), F.col("pv").alias("pz"), "pu", "pv")
    of = expand(of, rho, ("giver", "z", "z_deg", "pz"), keys)
    after = F.col("deg").isNull() | (F.col("deg") < F.col("z_deg")) | ((F.col("deg") == F.col("z_deg")) & (F.col("taker") < F.col("z")))
    distinct = 1 + (F.col("pu") != F.col("pv")).cast("int") + ((F.col("pz") != F.col("pu")) & (F.col("pz") != F.col("pv"))).cast("int")
    w = ask.join(of, ["key", "giver"]).filter(after).select("key", "giver", "taker", "z", distinct.alias("d"))
    close = expand(some.filter("closes").select(F.col("lo").alias("taker"), F.col("hi").alias("z"), "pu", "pv"), rho, ("taker", "z"), keys)
    t = w.join(close, ["key", "taker", "z"]).select(F.explode(F.array("giver", "taker", "z")).alias("id"), "d")
    return t.groupBy("id").agg(*[F.sum((F.col("d") == d).cast("long")).alias(f"t{d}") for d in (3, 2, 1)])


def combined(counts: DataFrame, rho: int, first_only: bool = False) -> DataFrame:
    """Sums over triples, divided once: t3 + t2 / (rho - 2) + t1 / C(rho - 1, 2), exact in integers."""
    s = counts.groupBy("id").agg(*[F.sum(c).alias(c) for c in ("t3", "t2", "t1")])
    if first_only:
        return s.select("id", (F.col("t3") + F.col("t2") + F.col("t1")).alias("triangles"))
    return s.select("id", F.expr(f"t3 + t2 div {rho - 2} + t1 div {comb(rho - 1, 2)}").alias("triangles"))


def local_part_triples(g: Graph, rho: int, kernel: str | Kernel = "ranked", hash: str = "affine", seed: int = 0, dedupe: str = "weights", assign: str = "hash") -> DataFrame:
    """id, triangles. dedupe 'weights' corrects repeats by exact weights, 'first' keeps a triangle in its least triple only.
    rho 1 is no partition at all: the ranked method."""
    if rho == 1:
        return local_triangles(g)
    parts = balanced_parts(g, rho) if assign == "balanced" else None
    first = dedupe == "first"
    return combined(_counts(g, rho, kernel, first, hash, seed, parts), rho, first)


def count_part_triples(g: Graph, rho: int, **options) -> DataFrame:
    return local_part_triples(g, rho, **options).agg(F.expr("coalesce(sum(triangles), 0) div 3").alias("triangles"))


def part_types(g: Graph, rho: int) -> DataFrame:
    """t3, t2, t1: triangles by the number of their distinct parts, after weighting."""
    s = _counts(g, rho, "ranked").agg(*[F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("t3", "t2", "t1")])
    return s.select(F.expr("t3 div 3").alias("t3"), F.expr(f"t2 div {3 * (rho - 2)}").alias("t2"), F.expr(f"t1 div {3 * comb(rho - 1, 2)}").alias("t1"))


def wave_triples(rho: int, waves: int) -> list[list[tuple[int, int, int]]]:
    """All triples of parts in so many waves (fewer, if there are fewer triples). Parts are gathered into blocks, and the triples of three blocks
    stay together, so that a wave needs the pairs of few blocks only."""
    blocks = next(b for b in range(1, rho + 1) if comb(b + 2, 3) >= waves or b == rho)
    triples = sorted(combinations(range(rho), 3), key=lambda t: ([p * blocks // rho for p in t], t))
    out: list[list[tuple[int, int, int]]] = [[] for _ in range(waves)]
    done = 0
    for _, same in groupby(triples, key=lambda t: [p * blocks // rho for p in t]):
        some = list(same)
        for t in some if len(some) * waves > 2 * len(triples) else [None]:
            now = [t] if t else some
            out[min(waves - 1, (2 * done + len(now)) * waves // (2 * len(triples)))] += now
            done += len(now)
    return [w for w in out if w]


def wave_pairs(triples: list[tuple[int, int, int]]) -> list[tuple[int, int]]:
    """The pairs of parts whose edges a wave reads."""
    return sorted({(i, j) for t in triples for i in t for j in t if i <= j})


def fine_parts(edges: DataFrame, rho: int, most: int) -> int:
    """rho, or as many more parts as leave ``most`` edges in a triple at most: about 9 m / rho squared, told by the edges of each pair of parts."""
    m = edges.count()
    r = max(rho, ceil(3 * sqrt(m / most)))
    while True:
        n = np.zeros((r, r), np.int64)
        for row in with_parts(edges, r).groupBy(F.least("pu", "pv").alias("i"), F.greatest("pu", "pv").alias("j")).count().collect():  # r squared rows at most
            n[row["i"], row["j"]] = row["count"]
        n += np.triu(n, 1).T
        own = np.diag(n)
        load = max(own[a] + own[b] + own[c] + n[a, b] + n[a, c] + n[b, c] for a, b, c in combinations(range(r), 3))
        if load <= most or r >= max(rho, MAX_PARTS):
            return r
        r = min(max(rho, MAX_PARTS), max(r + 1, ceil(r * sqrt(load / most))))


def local_part_waves(g: Graph, rho: int, waves: int, kernel: str | Kernel = "ranked", path: str | None = None, most: int = TASK_EDGES) -> DataFrame:
    """The same in waves over edges stored once by their pair of parts: a wave reads only the pairs that its triples hold
    (partition pruning) and unfolds edges only to these triples, so reading takes the place of one large shuffle, and a lost wave is repeated
    alone. rho and waves are the least: there are more parts where a triple would hold more than ``most`` edges, and so many more waves that
    one unfolds to about the rows of all edges; what it shuffled is deleted once its counts are staged."""
    from functools import reduce

    from ..sources.staging import stage, unstage

    edges = stage(g.edges, compression="zstd", free=True)
    fine = fine_parts(edges, rho, most)
    if fine > rho:
        rho, waves = fine, max(waves, ceil(1.5 * (fine - 1) * (fine - 2) / fine))
    p = with_parts(edges, rho).select("u", "v", F.least("pu", "pv").alias("pi"), F.greatest("pu", "pv").alias("pj"))
    stored = stage(p.repartition("pi", "pj"), path, ["pi", "pj"], compression="zstd", free=True)
    unstage(edges)
    k = KERNELS[kernel] if isinstance(kernel, str) else kernel
    done = []
    for mine in wave_triples(rho, waves):
        keys = [(a * rho + b) * rho + c for a, b, c in mine]
        rows = wave_edges(stored, mine).select("u", "v", F.col("pi").alias("pu"), F.col("pj").alias("pv"))
        done.append(stage(expand(rows, rho, only=keys).groupBy("key").applyInArrow(triangle_kernel(rho, k), _COUNTS_DDL), compression="zstd", free=True))
    return combined(reduce(DataFrame.unionByName, done), rho)


def wave_edges(stored: DataFrame, triples: list[tuple[int, int, int]], i: str = "pi", j: str = "pj", both: bool = False) -> DataFrame:
    """What a wave reads of edges stored by two parts, the lesser one first or (``both``) in either order: one condition on the folders for each
    first part."""
    pairs = wave_pairs(triples)
    pairs = sorted({*pairs, *((b, a) for a, b in pairs)}) if both else pairs
    want = F.lit(False)
    for p, some in groupby(pairs, key=lambda p: p[0]):
        want = want | ((F.col(i) == p) & F.col(j).isin([q for _, q in some]))
    return stored.filter(want)
