"""Every query by name, and the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from hostgraph.plans import core, oracles, relational, workloads
from hostgraph.streaming import stream


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {**core.QUERIES, **relational.QUERIES, **workloads.QUERIES, **stream.QUERIES}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, sql in oracles.all_sql().items() if name in queries()}
