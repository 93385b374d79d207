"""The registered queries with their SQL: joins, ledgers, the surrounding operators, streams."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import joins, measures, streams, surface

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {}
    for part in (joins, measures, surface, streams):
        out |= part.queries()
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for part in (joins, measures, surface, streams):
        out |= part.oracle_sql()
    return out
