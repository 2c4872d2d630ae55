"""All registered queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from farcell.plans import around, methods, workloads  # noqa: F401  (they register themselves)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(methods.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(methods.ORACLES)
