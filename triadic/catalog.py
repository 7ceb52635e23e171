"""Every registered query of the engine and its DuckDB twin."""

from __future__ import annotations

from .queries import core, relational, streams

QUERIES = {**core.QUERIES, **relational.QUERIES, **streams.QUERIES}
ORACLE = {**core.ORACLE, **relational.ORACLE, **streams.ORACLE}
