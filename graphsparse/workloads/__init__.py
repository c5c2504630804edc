"""Registered workloads of the engine: name to query, and name to the DuckDB SQL that must give the same rows."""

from __future__ import annotations

from graphsparse.workloads import graphs, measures, operators, streams, training

MODULES = (graphs, operators, measures, training, streams)

QUERIES = {k: v for m in MODULES for k, v in m.QUERIES.items()}
ORACLE_SQL = {k: v for m in MODULES for k, v in m.ORACLE_SQL.items()}
