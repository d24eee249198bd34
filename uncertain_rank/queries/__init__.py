"""Registered queries over the shared tables, each with the SQL that it must equal."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]


def registered() -> tuple[dict[str, Query], dict[str, str]]:
    from uncertain_rank.queries import methods, relational, streams

    found: dict[str, Query] = {}
    sql: dict[str, str] = {}
    for module in (methods, relational, streams):
        found |= module.QUERIES
        sql |= module.SQL
    return found, sql
