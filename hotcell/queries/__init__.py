"""Registered queries of the spatial engine and their DuckDB twins."""

from . import adaptive, methods, ranges, relational, streams

QUERIES = {**ranges.QUERIES, **methods.QUERIES, **adaptive.QUERIES, **relational.QUERIES, **streams.QUERIES}
SQL = {**ranges.SQL, **methods.SQL, **adaptive.SQL, **relational.SQL, **streams.SQL}
