"""Fixed schemas of the intermediates, and a check that a frame has one."""

from __future__ import annotations

from pyspark.sql import DataFrame

RAW_EDGES = {"src": "bigint", "dst": "bigint"}
EDGE_SET = {"u": "bigint", "v": "bigint"}
DEGREES = {"id": "bigint", "degree": "bigint"}
RANKED_EDGES = {"lo": "bigint", "hi": "bigint", "lo_deg": "bigint", "hi_deg": "bigint"}
WEDGES = {"pivot": "bigint", "a": "bigint", "b": "bigint"}
TRIANGLES = {"x": "bigint", "y": "bigint", "z": "bigint"}
LOCAL = {"id": "bigint", "triangles": "bigint"}
CLUSTERING = {"id": "bigint", "degree": "bigint", "triangles": "bigint", "cc": "double"}


def require(df: DataFrame, schema: dict[str, str]) -> DataFrame:
    """df, if it has these columns with these types (more are allowed); else a ValueError that names the difference."""
    have = dict(df.dtypes)
    wrong = {c: (have.get(c), t) for c, t in schema.items() if have.get(c) != t}
    if wrong:
        raise ValueError(f"schema differs in (found, wanted): {wrong}")
    return df
