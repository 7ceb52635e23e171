"""Places and running sums over a whole frame without a window over all its rows: the frame is cut into ranges of the
order, windows run within a range, and the ranges' totals (a row for each) shift them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.staging import stage


def ranged(df: DataFrame, order: list[Column]) -> DataFrame:
    """df cut into ranges of the order, told by _range. Rows equal in the order are in the same one. Staged, as a second cut might differ."""
    return stage(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()))


def shifted(rows: DataFrame, sums: dict[str, Column]) -> DataFrame:
    """rows of ``ranged`` with _before_<name>, the sum over all earlier ranges, and _all_<name>, that over all."""
    earlier = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    total = rows.groupBy("_range").agg(*[F.sum(c).alias(k) for k, c in sums.items()])  # a row for each range
    everything = Window.partitionBy(F.lit(0))
    total = total.select("_range", *[F.coalesce(F.sum(k).over(earlier), F.lit(0)).alias(f"_before_{k}") for k in sums], *[F.sum(k).over(everything).alias(f"_all_{k}") for k in sums])
    return rows.join(F.broadcast(total), "_range")


def within(order: list[Column]):
    return Window.partitionBy("_range").orderBy(*order)


def places(df: DataFrame, order: list[Column], name: str = "place") -> DataFrame:
    """df with each row's place (from 1) and the number of rows, _n. The order must tell all rows apart."""
    rows = shifted(ranged(df, order), {"n": F.lit(1)})
    return rows.withColumn(name, F.col("_before_n") + F.row_number().over(within(order))).withColumn("_n", F.col("_all_n")).drop("_range", "_before_n", "_all_n")


def tiles(df: DataFrame, order: list[Column], n: int, name: str = "tile") -> DataFrame:
    """df with the number of its tile: n of them, as equal as can be, the first ones larger by a row where they must be."""
    rows = places(df, order, "_place")
    small = F.floor(F.col("_n") / n)
    large = F.pmod("_n", F.lit(n))  # so many tiles hold small + 1 rows
    k, edge = F.col("_place") - 1, large * (small + 1)
    tile = F.when(k < edge, F.floor(k / (small + 1))).otherwise(large + F.floor((k - edge) / F.greatest(small, F.lit(1)))) + 1
    return rows.withColumn(name, tile.cast("int")).drop("_place", "_n")


def distribution(df: DataFrame, by: str, cume: str = "cd", percent: str = "pr") -> DataFrame:
    """df with the cumulative distribution and the percent rank of a column; equal values share them."""
    order = [F.col(by)]
    rows = shifted(ranged(df, order), {"n": F.lit(1)})
    upto = F.col("_before_n") + F.count(F.lit(1)).over(within(order).rangeBetween(Window.unboundedPreceding, Window.currentRow))
    rank = F.col("_before_n") + F.rank().over(within(order))
    rest = F.greatest(F.col("_all_n") - 1, F.lit(1))
    return rows.withColumn(cume, upto / F.col("_all_n")).withColumn(percent, (rank - 1) / rest).drop("_range", "_before_n", "_all_n")


def running_share(df: DataFrame, order: list[Column], weight: Column, name: str = "share") -> DataFrame:
    """df with its place and the running sum of a weight over the sum of all. The order must tell all rows apart."""
    rows = shifted(ranged(df, order), {"n": F.lit(1), "w": weight})
    upto = F.col("_before_w") + F.sum(weight).over(within(order).rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.withColumn("place", F.col("_before_n") + F.row_number().over(within(order)))
    return rows.withColumn(name, upto / F.col("_all_w")).drop("_range", "_before_n", "_all_n", "_before_w", "_all_w")
