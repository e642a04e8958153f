"""All queries of the engine, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from retract.plans import bayes, collaborative, neighbours, regression, relational, streams, workloads

PARTS = (collaborative, regression, neighbours, bayes, relational, streams, workloads)
flagship = collaborative.flagship


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: v for part in PARTS for k, v in part.QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {k: v for part in PARTS for k, v in part.SQL.items()}
