"""Column functions that the operators share, and their SQL names."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def ratio(a: Column, b: Column) -> Column:
    """a / b, NULL where b is 0 or NULL."""
    return F.when(b != 0, a / b)


def round_scaled(x: Column, digits: int) -> Column:
    """x to ``digits`` decimals as the SQL rounds: the double x * 10^digits decides (57.49... for 0.575), while F.round goes by the shortest decimal of x."""
    return F.round(x * F.lit(10.0**digits), 0) / F.lit(10.0**digits)


def f_measure(tpr: Column, precision: Column) -> Column:
    """Harmonic mean, 0 where both are 0."""
    return F.when(tpr + precision > 0, 2 * tpr * precision / (tpr + precision)).otherwise(F.lit(0.0))


def register(spark: SparkSession) -> None:
    """SQL functions ``domain_of(host)``, ``f_measure(tpr, precision)`` and ``null_ratio(a, b)`` for the session: expressions, so Catalyst inlines them."""
    for text in (
        "CREATE OR REPLACE TEMPORARY FUNCTION domain_of(host STRING) RETURNS STRING RETURN substring_index(host, '.', -2)",
        "CREATE OR REPLACE TEMPORARY FUNCTION f_measure(tpr DOUBLE, p DOUBLE) RETURNS DOUBLE RETURN CASE WHEN tpr + p > 0 THEN 2 * tpr * p / (tpr + p) ELSE 0D END",
        "CREATE OR REPLACE TEMPORARY FUNCTION null_ratio(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN CASE WHEN b <> 0 THEN a / b END",
    ):
        spark.sql(text)
