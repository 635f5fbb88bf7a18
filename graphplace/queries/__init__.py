"""Registered queries with their DuckDB SQL where SQL can express them."""

from __future__ import annotations

from graphplace.queries import graph, relational, streams

QUERIES = {**graph.QUERIES, **relational.QUERIES, **streams.QUERIES}
ORACLE_SQL = {**graph.ORACLE_SQL, **relational.ORACLE_SQL, **streams.ORACLE_SQL}
