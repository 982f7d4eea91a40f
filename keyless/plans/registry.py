"""All queries of the library, by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import level_queries, part_queries, people_queries, table_queries

_MODULES = (part_queries, level_queries, table_queries, people_queries)
QUERIES = {name: query for module in _MODULES for name, query in module.QUERIES.items()}
ORACLE_SQL = {name: sql for module in _MODULES for name, sql in module.ORACLE_SQL.items()}
