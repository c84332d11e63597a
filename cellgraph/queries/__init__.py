"""Named queries over the given tables, with the SQL that gives the same rows where SQL can."""

from cellgraph.queries.registry import ORACLE_SQL, QUERIES

__all__ = ["ORACLE_SQL", "QUERIES"]
