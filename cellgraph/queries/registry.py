"""The registry that the query modules fill."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
_ALL: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        if name in _ALL:
            raise ValueError(f"two queries named {name}")
        _ALL[name] = f
        if sql is not None:
            _SQL[name] = sql
        return f

    return put


from cellgraph.queries import graphs, partitions, relational, runtime, streams  # noqa: E402, F401

QUERIES, ORACLE_SQL = dict(_ALL), dict(_SQL)
