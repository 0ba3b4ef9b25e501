"""All registered queries of the engine and the SQL that says the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import queries_experiments, queries_relational, queries_skyline, queries_streaming

entry = queries_skyline.entry


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {**queries_skyline.Q, **queries_experiments.Q, **queries_relational.Q, **queries_streaming.Q}


def oracle_sql() -> dict[str, str]:
    return {**queries_skyline.O, **queries_experiments.O, **queries_relational.O, **queries_streaming.O}
