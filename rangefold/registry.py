"""All queries of this package and their oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from rangefold import surface, workloads


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: w.run for k, w in workloads.catalogue().items()} | surface.queries()


def oracle_sql() -> dict[str, str]:
    return {k: w.oracle() for k, w in workloads.catalogue().items()} | surface.oracle_sql()
