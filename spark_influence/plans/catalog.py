"""All queries outside the corpus operators, with their DuckDB twins."""

from __future__ import annotations

from ..operators import graph_queries, relops
from ..streaming import feeds
from . import workloads

MODULES = [graph_queries, relops, feeds, workloads]


def queries() -> dict:
    return {name: f for m in MODULES for name, f in m.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {name: q for m in MODULES for name, q in m.ORACLES.items()}
