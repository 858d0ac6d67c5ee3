"""All named queries of the library."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ndv.plans import experiments, measured, more, reported, whole, workloads  # noqa: F401  they register their queries
from ndv.plans import queries as q
from ndv.streaming import queries as streams  # noqa: F401  registers its queries


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(q.QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(q.SQL)
