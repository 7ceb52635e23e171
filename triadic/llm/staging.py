"""Staged results in the folder that the cluster shares, and sizes for planning."""

from __future__ import annotations

import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type


def carried(df: DataFrame, carry: tuple[str, ...]) -> tuple[list, str, list[tuple[str, pa.DataType]]]:
    """For operators that hand columns on unchanged: the columns under private names, their DDL and their Arrow fields."""
    cols = [F.col(c).alias(f"_c{i}") for i, c in enumerate(carry)]
    kinds = df.select(*cols).schema.fields if cols else []
    ddl = "".join(f", _c{i} {f.dataType.simpleString()}" for i, f in enumerate(kinds))
    return cols, ddl, [(f"_c{i}", to_arrow_type(f.dataType)) for i, f in enumerate(kinds)]


def named(df: DataFrame, carry: tuple[str, ...]) -> DataFrame:
    return df.withColumnsRenamed({f"_c{i}": c for i, c in enumerate(carry)})


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir. Only where that is unset and all tasks run in this process (tests), one of our own:
    on a cluster a machine's own folder would lose what the others write."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        at = getattr(shared_folder, "own", None)
        if at is None:
            at = shared_folder.own = "file://" + tempfile.mkdtemp(prefix="staged-")
    return at.rstrip("/")


_FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def staged(df: DataFrame, name: str = "stage", compression: str | None = None, free: bool = False) -> DataFrame:
    """Write df to the shared folder and read it again: the result survives lost executors and cuts lineage. With ``free``, what
    was shuffled on the way is deleted as soon as the result is written, not when the driver next collects its garbage."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(_FREE, None)
    if free:
        spark.conf.set(_FREE, "true")
    try:
        (df.write.option("compression", compression) if compression else df.write).parquet(path)
    finally:
        if free and before is None:
            spark.conf.unset(_FREE)
        elif free:
            spark.conf.set(_FREE, before)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


def input_bytes(df: DataFrame) -> int | None:
    """The optimiser's size estimate of a frame's leaves (file sizes for file scans); None if it has none."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    total = sum(int(leaves.apply(i).stats().sizeInBytes()) for i in range(leaves.size()))
    return total if total < 1 << 60 else None


def sized(df: DataFrame, name: str = "input") -> tuple[DataFrame, int]:
    """df and the bytes of its files; a frame whose size the optimiser can't tell is staged first."""
    size = input_bytes(df)
    if size is None:
        df = staged(df, name)
        size = input_bytes(df) or 0
    return df, size


def buckets(df: DataFrame, per_bucket: int, least: int = 16) -> tuple[DataFrame, int]:
    """df (see ``sized``) and a power of two of hash buckets, as many as keep one at about ``per_bucket`` bytes of the input's
    files, however large that is."""
    df, size = sized(df)
    return df, 1 << (max(least, -(-size // per_bucket)) - 1).bit_length()
