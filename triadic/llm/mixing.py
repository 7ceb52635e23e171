"""Mixing sources to target weights, in DataFrame functions only.

Each source's words, in a fixed pseudorandom order of its documents, form one stream that is cut into blocks of
``block`` words. The mix is a row of slots, one block each, dealt to output shards of ``shard_slots`` slots. The shards' source counts
are drawn without replacement from all slots together: a keyed permutation puts each slot in its place, so a shard's counts are a
multinomial draw on the condition that the shards' counts add up to the slots that each source's target asks for (free multinomial
counts would miss small targets by a third, and go beyond three passes of sources at their cap). The slots of a source
are numbered; number k is block perm(k mod n) of pass k div n, where perm is a keyed permutation of the source's n block numbers (a
swap-or-not shuffle: exact on any n, computed per number, without sorting). Joining slots and blocks by (source, block number) gives
the mix. No source has slots beyond three passes, so no document is taken more than three times.

Scale: the hot source isn't gathered anywhere. Prefix sums run within (source, part) groups of bounded size, where a
part is a hash class of documents, and over the parts' sums; slots and blocks are joined by number. Sums over sources run in ranges of
``SOURCES`` of them, so their number isn't bounded by a task either.

Defined cases: a null text has size 0; documents of size 0 are taken 0 times; a null source is a source of its own,
last in the order of weights; null and repeated doc_ids are rows of their own (repeated rows are each a document). With
no words at all every target is 0. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .staging import sized, staged

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (5, 2, 1)
MOST = 3
SOURCES = 200_000


def size_of(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def permuted(x: Column, n: Column, key: list[Column | int | str], rounds: int = 20) -> Column:
    """A pseudorandom permutation of 0..n-1 at x: each round mirrors x at a keyed point, or doesn't, by a keyed coin
    that both mirror images share."""
    k = [p if isinstance(p, Column) else F.lit(p) for p in key]

    def one(at: Column, i: Column) -> Column:
        other = F.pmod(F.pmod(F.xxhash64(*k, i, F.lit(1)), n) - at, n)
        return F.when(F.pmod(F.xxhash64(*k, i, F.greatest(at, other), F.lit(2)), F.lit(2)) == 0, at).otherwise(other)

    return F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), x.cast("long"), one)


def sums_before(rows: DataFrame, order: list[Column], sums: dict[str, Column]) -> DataFrame:
    """rows with, for each name, the sum of its column over the rows that come before. Rows are cut into ranges of the
    order; sums run within a range and over the ranges' totals."""
    n = -(-rows.count() // SOURCES)
    if n > 1:
        rows = staged(rows.repartitionByRange(n, *order).withColumn("_range", F.spark_partition_id()), "ranges")
    else:
        rows = rows.withColumn("_range", F.lit(0))
    zero = lambda c: F.coalesce(c, F.lit(0))
    earlier = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    total = rows.groupBy("_range").agg(*[F.sum(c).alias(f"_{k}") for k, c in sums.items()])
    total = total.select(F.col("_range").alias("_r"), *[zero(F.sum(f"_{k}").over(earlier)).alias(f"_{k}") for k in sums])  # a row for each range
    within = Window.partitionBy("_range").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.select("*", *[zero(F.sum(c).over(within)).alias(k) for k, c in sums.items()])
    rows = rows.join(F.broadcast(total), F.col("_range") == F.col("_r"))
    return rows.withColumns({k: F.col(k) + F.col(f"_{k}") for k in sums}).drop("_range", "_r", *[f"_{k}" for k in sums])


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """sizes(source, source_size), one row a source -> source, source_size, target.

    Sources ask for their share by weight; none gets more than ``most`` times its size, and what it can't take goes to
    the others by weight. The final targets are min(most * size, rate * weight) for one rate; sorted by
    size over weight the capped sources come first, so the rate follows from running sums."""
    nulls_last = F.col("source").isNull()
    t = sums_before(sizes, [nulls_last, F.encode("source", "UTF-8")], {"place": F.lit(1)})
    pick = F.element_at(F.array(*[F.lit(w) for w in weights]), (F.pmod(F.col("place"), F.lit(len(weights))) + 1).cast("int"))
    t = t.withColumn("w", pick.cast("double")).drop("place")
    t = sums_before(t, [F.col("source_size") / F.col("w"), F.col("w"), nulls_last, F.col("source")], {"capped": F.col("source_size"), "w_gone": F.col("w")})
    every = sizes.agg(F.sum("source_size").alias("total")).crossJoin(t.agg(F.sum("w").alias("w_all")))  # one row
    t = t.crossJoin(F.broadcast(every)).withColumn("rate", (F.col("total") - F.col("capped") * most) / (F.col("w_all") - F.col("w_gone")))
    # the first source whose cap isn't below its share by the rate fixes the rate; all before it are at their caps
    fits = F.col("source_size") * most >= F.col("rate") * F.col("w")
    rate = t.filter(fits).agg(F.min(F.struct(F.col("source_size") / F.col("w"), F.col("rate")))["rate"].alias("fixed"))  # one row
    cap = (F.col("source_size") * most).cast("double")
    return t.crossJoin(F.broadcast(rate)).select("source", "source_size", "w", F.coalesce(F.least(cap, F.col("fixed") * F.col("w")), cap).alias("target"))


def parts_for(bytes_in: int, part_bytes: int = 8 << 20) -> int:
    """Hash classes of documents, so that one of a source holds at most a few thousand."""
    return max(64, min(1 << 20, -(-bytes_in // part_bytes)))


def placed(docs: DataFrame) -> DataFrame:
    """docs(doc_id, source, size, part, ...) with ``start``, the number of the document's first word in its source's stream."""
    sums = docs.groupBy("source", "part").agg(F.sum("size").alias("part_size"))
    base = Window.partitionBy("source").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select(F.col("source").alias("_s"), F.col("part").alias("_p"), F.coalesce(F.sum("part_size").over(base), F.lit(0)).alias("part_start"))
    within = Window.partitionBy("source", "part").orderBy("doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    d = docs.withColumn("start", F.coalesce(F.sum("size").over(within), F.lit(0)))
    return d.join(sums, d["source"].eqNullSafe(sums["_s"]) & (d["part"] == sums["_p"])).withColumn("start", F.col("start") + F.col("part_start")).drop("_s", "_p", "part_start", "part")


def slots(plan: DataFrame, block: int, shard_slots: int, seed: int, most: int = MOST, tasks: int = 16) -> DataFrame:
    """plan(source, source_size, target) -> source, shard, pass, block_no: one row for each slot of the mix."""
    p = plan.filter("target > 0").withColumn("n_blocks", F.ceil(F.col("source_size") / block))
    # slots that a source should get: its last block is short, so it counts by its mean block
    want = F.round(F.col("target") * F.col("n_blocks") / F.col("source_size")).cast("long")
    p = p.withColumn("n_slots", F.least(F.greatest(want, F.lit(1)), F.col("n_blocks") * most))
    p = sums_before(p, [F.col("source").isNull(), F.col("source")], {"offset": F.col("n_slots")})
    p = p.crossJoin(F.broadcast(p.agg(F.sum("n_slots").alias("all_slots"))))  # one row
    # the rows are few and small but each stands for many slots: deal them out before they unfold
    step = F.lit(1 << 16)
    runs = p.select("source", "n_blocks", "n_slots", "offset", "all_slots", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("n_slots") - 1) / step))).alias("run"))
    runs = runs.repartition(tasks, "source", "run")
    k = F.explode(F.sequence(F.col("run") * step, F.least((F.col("run") + 1) * step, F.col("n_slots")) - 1)).alias("k")
    turn = F.floor(F.col("k") / F.col("n_blocks")).cast("long")
    shard = F.floor(permuted(F.col("offset") + F.col("k"), F.col("all_slots"), [seed, "shards"]) / shard_slots).cast("long")
    number = permuted(F.col("k") % F.col("n_blocks"), F.col("n_blocks"), [seed, F.coalesce("source", F.lit("")), turn])
    return runs.select("source", "n_blocks", "offset", "all_slots", k).select("source", shard.alias("shard"), turn.alias("pass"), number.alias("block_no"))


def pieces(placed_docs: DataFrame, block: int) -> DataFrame:
    """A row for each block that a document reaches into: block_no and the words of the document within it."""
    first, last = F.floor(F.col("start") / block), F.floor((F.col("start") + F.col("size") - 1) / block)
    p = placed_docs.filter("size > 0").withColumn("block_no", F.explode(F.sequence(first.cast("long"), last.cast("long"))))
    a = F.greatest(F.col("start"), F.col("block_no") * block)
    b = F.least(F.col("start") + F.col("size"), (F.col("block_no") + 1) * block)
    return p.withColumn("from_word", a - F.col("start")).withColumn("n_words", b - a)


def mix(docs: DataFrame, block: int = 128, shard_slots: int = 4096, seed: int = 11, carry: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, where, times): docs staged with a row number; each row's size, start and target; how often the mix takes
    each block of a source."""
    docs, size = sized(docs)
    parts = parts_for(size)
    # rows that share a doc_id, or have none, are told apart by their text
    part = F.pmod(F.xxhash64("doc_id", F.xxhash64("text"), F.lit(7)), F.lit(parts)).cast("int")
    rows = docs.select("doc_id", "source", size_of(F.col("text")).alias("size"), part.alias("part"), *[F.col(c).alias(f"_c{i}") for i, c in enumerate(carry)])
    rows = staged(rows.withColumn("row", F.monotonically_increasing_id()), "sizes")
    plan = staged(targets(staged(rows.groupBy("source").agg(F.sum("size").alias("source_size")), "sources")).drop("w"), "targets")
    times = slots(plan, block, shard_slots, seed, tasks=parts).groupBy("source", "block_no").agg(F.count(F.lit(1)).alias("times"))
    where = placed(rows.select("row", "doc_id", "source", "size", "part"))
    where = where.join(plan.select(F.col("source").alias("_s"), "source_size", "target"), F.col("source").eqNullSafe(F.col("_s"))).drop("_s")
    return rows, where, times


def _pieces_taken(where: DataFrame, times: DataFrame, block: int) -> DataFrame:
    cut = pieces(where.select("row", "source", "start", "size"), block)
    # the planner sees only the small plan that the slots unfold from: without the hint it would broadcast them
    t = times.select(F.col("source").alias("_s"), F.col("block_no").alias("_b"), "times").hint("merge")
    return cut.join(t, (cut["block_no"] == t["_b"]) & cut["source"].eqNullSafe(t["_s"]))


def taken(docs: DataFrame, block: int = 128, shard_slots: int = 4096, seed: int = 11) -> DataFrame:
    """doc_id, source, size, source_size, target, taken: one row for each row of docs."""
    _, where, times = mix(docs, block, shard_slots, seed)
    got = _pieces_taken(where, times, block).groupBy("row").agg(F.sum(F.col("n_words") * F.col("times")).alias("taken"))
    return where.join(got.hint("merge"), "row", "left").select("doc_id", "source", "size", "source_size", "target", F.coalesce("taken", F.lit(0)).cast("long").alias("taken"))


def mixed_documents(docs: DataFrame, block: int = 128, shard_slots: int = 4096, seed: int = 11) -> DataFrame:
    """The mix as documents: docs with the text that each pass takes of them, so that a document is there as often as its most
    taken block, three times at most. A pass that takes all of a document has its text unchanged, another the words of
    the blocks it takes, joined by single spaces. Documents of which nothing is taken are left out."""
    carry = tuple(docs.columns)
    rows, where, times = mix(docs, block, shard_slots, seed, carry)
    piece = F.struct("from_word", "n_words", "times")
    got = _pieces_taken(where, times, block).groupBy("row").agg(F.array_sort(F.collect_list(piece)).alias("pieces"))
    out = rows.join(got.hint("merge"), "row").withColumn("pass", F.explode(F.sequence(F.lit(1).cast("long"), F.array_max(F.transform("pieces", lambda p: p["times"])))))
    mine = F.filter("pieces", lambda p: p["times"] >= F.col("pass"))
    out = out.withColumn("mine", mine).withColumn("n_mine", F.aggregate("mine", F.lit(0).cast("long"), lambda a, p: a + p["n_words"]))
    text = F.col(f"_c{carry.index('text')}")
    words = F.regexp_extract_all(text, F.lit(WORD), F.lit(0))
    some = F.array_join(F.flatten(F.transform("mine", lambda p: F.slice(words, (p["from_word"] + 1).cast("int"), p["n_words"].cast("int")))), " ")
    out = out.withColumn("_text", F.when(F.col("n_mine") == F.col("size"), text).otherwise(some))
    return out.select(*[F.col("_text").alias("text") if c == "text" else F.col(f"_c{i}").alias(c) for i, c in enumerate(carry)])
