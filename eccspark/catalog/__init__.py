"""Registered queries of the graph engine and their DuckDB SQL."""

from __future__ import annotations

from . import estimates, graphs, relational, streams

MODULES = (graphs, estimates, relational, streams)
QUERIES = {k: f for m in MODULES for k, f in m.QUERIES.items()}
ORACLE_SQL = {k: s for m in MODULES for k, s in m.ORACLE_SQL.items()}
