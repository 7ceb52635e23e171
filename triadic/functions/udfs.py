"""Functions that SQL lacks: an Arrow kernel twin, a table function, an aggregate, and SQL-bodied functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.graph import FACTOR, MODULUS, OFFSET


@F.arrow_udf(T.IntegerType())
def sorted_intersect_size(a: pa.Array, b: pa.Array) -> pa.Array:
    """How many elements two sorted arrays of distinct numbers share: the twin of size(array_intersect)."""
    out = []
    for x, y in zip(a, b, strict=True):
        if not (x.is_valid and y.is_valid):
            out.append(None)
            continue
        x, y = x.values.to_numpy(zero_copy_only=False), y.values.to_numpy(zero_copy_only=False)
        k = np.searchsorted(y, x)
        out.append(int((y[np.minimum(k, max(0, len(y) - 1))] == x).sum()) if len(x) and len(y) else 0)
    return pa.array(out, pa.int32())


@F.udtf(returnType=T.StructType([T.StructField(c, T.IntegerType()) for c in "abc"]))
class PartTriples:
    """part_triples(i, j, rho): the triples of parts that hold i and j."""

    def eval(self, i: int, j: int, rho: int):
        have = {i, j}
        others = [p for p in range(rho) if p not in have]
        if len(have) == 2:
            for p in others:
                yield tuple(sorted((i, j, p)))
        else:
            for k, p in enumerate(others):
                for q in others[k + 1 :]:
                    yield tuple(sorted((i, p, q)))


@F.pandas_udf(T.ArrayType(T.LongType()))
def edge_reservoir(code: pd.Series) -> list:
    """Up to eight edge codes of a group, those with the smallest hashes: a repeatable sample."""
    c = np.sort(code.to_numpy(np.int64))
    h = (c * np.int64(FACTOR) + OFFSET) % MODULUS
    return c[np.lexsort((c, h))[:8]].tolist()


def vector_cosine(a: str, b: str) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def register(spark: SparkSession) -> None:
    """choose2, choose3, node_part and multiplicity as SQL functions; part_triples as a table function."""
    for text in (
        "choose2(n BIGINT) RETURNS BIGINT RETURN n * (n - 1) DIV 2",
        "choose3(n BIGINT) RETURNS BIGINT RETURN n * (n - 1) * (n - 2) DIV 6",
        f"node_part(x BIGINT, rho INT) RETURNS INT RETURN CAST(pmod(pmod(pmod(x, {MODULUS}) * {FACTOR} + {OFFSET}, {MODULUS}), rho) AS INT)",
        "multiplicity(d INT, rho INT) RETURNS BIGINT RETURN CASE d WHEN 3 THEN 1 WHEN 2 THEN rho - 2 ELSE (rho - 1) * (rho - 2) DIV 2 END",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udtf.register("part_triples", PartTriples)


def register_graph(g, name: str) -> None:
    """name_edges, name_arcs, name_degrees, name_ranked as views."""
    for part, df in (("edges", g.edges), ("arcs", g.arcs), ("degrees", g.degrees), ("ranked", g.ranked)):
        df.createOrReplaceTempView(f"{name}_{part}")
