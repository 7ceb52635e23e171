"""A corpus pipeline of five stages; each works on all that the one before it kept.

``run(spark, sf_dir)`` applies STAGES to the documents table. A stage's result is written as Parquet in the shared folder and read
again as the next one's input. ORACLE_SQL is None: the network of the first stage and the keyed draws of the fourth
can't be told in SQL; the tests compare each stage with a brute-force version.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from triadic.llm import bpe, language_id, minhash, mixing, substring_dedup
from triadic.llm.staging import staged

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
LEAST_SCORE = 0.35


def documents_of(df: DataFrame) -> DataFrame:
    """The columns of documents, with n_chars following the text."""
    return df.select("doc_id", "text", "lang", "source", F.coalesce(F.length("text"), F.lit(0)).cast("long").alias("n_chars"))


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter, or in none of the learned languages, go; a missing label gets the prediction."""
    net = language_id.train(docs, language_id.remainder(4) != 2)
    out = language_id.predict(docs, net, ("text", "lang", "source"))
    kept = out.filter((F.col("lang_pred") != language_id.UNKNOWN) & (F.col("score") >= LEAST_SCORE))
    return documents_of(kept.withColumn("lang", F.coalesce("lang", "lang_pred")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays (five words, similarity 0.8 or more), that of the smallest doc_id. Rows count one
    by one, whether their doc_ids repeat or are null; those without words are in no group."""
    numbered = staged(docs.withColumn("row", F.monotonically_increasing_id()), "numbered", "zstd")
    found = minhash.near_duplicates(numbered.select(F.col("row").alias("doc_id"), "text"), shingle=5, percent=80).select(F.col("doc_id").alias("row"), "component_id", "kept")
    found = staged(found, "groups")
    several = found.filter("not kept").select("component_id").distinct()
    members = found.join(several.hint("merge"), "component_id").join(numbered.select("row", "doc_id").hint("merge"), "row")
    stays = members.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "row"))["row"].alias("stays"))
    gone = members.join(stays.hint("merge"), "component_id").filter("row <> stays").select("row")
    return documents_of(numbered.join(gone.hint("merge"), "row", "left_anti"))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words in windows that also start earlier go; a document of which nothing is left goes; others stay as they are."""
    out = substring_dedup.remove_repeats(docs, carry=("text", "lang", "source"))
    out = out.withColumn("text", F.when(F.col("n_removed") > 0, F.col("kept")).otherwise(F.col("text")))
    return documents_of(out.filter((F.col("n_removed") == 0) | (F.col("n_removed") < F.col("n_words"))))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources mixed to their target weights."""
    return documents_of(mixing.mixed_documents(docs))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Byte-level BPE ids of each document, and whether they decode to its bytes."""
    out = bpe.round_trip(docs, carry=("text", "lang", "source"))
    same = F.col("decoded") == F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    return out.select("doc_id", "lang", "source", F.size("ids").cast("long").alias("n_tokens"), "ids", same.alias("round_trip"))


STAGES = [
    ("language_id", language),
    ("near_dedup", near_duplicates),
    ("substring_dedup", repeated_passages),
    ("mixing", mixture),
    ("byte_bpe", tokens),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(*COLUMNS)
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), name)
    return docs
