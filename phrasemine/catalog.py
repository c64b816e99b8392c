"""Names of the registered queries, and the SQL that says what each returns."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import queries_phrases, queries_tables

_all = queries_phrases.found | queries_tables.found


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, (f, _) in _all.items()}


def oracle_sql() -> dict[str, str]:
    return {name: text for name, (_, text) in _all.items() if text}
