"""Stages: a frame written to the shared folder and read back, so that lost executors cost no recomputation."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; only where that is unset and all tasks run in this process, one of our own."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        at = getattr(shared_folder, "own", None) or "file://" + tempfile.mkdtemp(prefix="triadic-")
        shared_folder.own = at
    return at.rstrip("/")


_FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def stage(df: DataFrame, path: str | None = None, partition_by: list[str] | None = None, compression: str | None = None, free: bool = False) -> DataFrame:
    """With ``free``, what was shuffled on the way is deleted as soon as the stage is written, not when the driver next collects its garbage."""
    spark = df.sparkSession
    path = path or f"{shared_folder(spark)}/stage-{uuid.uuid4().hex}"
    w = df.write.mode("overwrite")
    w = w.option("compression", compression) if compression else w
    before = spark.conf.get(_FREE, None)
    if free:
        spark.conf.set(_FREE, "true")
    try:
        (w.partitionBy(*partition_by) if partition_by else w).parquet(path)
    finally:
        if free and before is None:
            spark.conf.unset(_FREE)
        elif free:
            spark.conf.set(_FREE, before)
    fs, at = _place(spark, path)
    fs.deleteOnExit(at)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def unstage(df: DataFrame) -> None:
    """Deletes a stage that nothing reads any more."""
    fs, at = _place(df.sparkSession, df.staged_at)
    fs.delete(at, True)


def _place(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at
