"""Scores are rounded as the SQL rounds them."""

import duckdb
import pytest
from pyspark.sql import functions as F

from hostgraph.functions.columns import round_scaled
from hostgraph.plans import core


@pytest.mark.parametrize(("digits", "denominators"), [(2, range(1, 401)), (6, (128, 640, 3200, 112_000))])
def test_halves_go_the_way_of_the_sql(spark, digits, denominators):
    rows = [(k, n) for n in denominators for k in range(min(n, 20_000) + 1)]
    got = spark.createDataFrame(rows, "k long, n long").select("k", "n", round_scaled(F.col("k") / F.col("n"), digits).alias("p")).toPandas()  # noqa: F841
    assert duckdb.sql(f"SELECT count(*), count(*) FILTER (p <> round(k / n, {digits})) FROM got").fetchall() == [(len(rows), 0)]


def test_a_score_of_23_of_40_neighbours(spark, monkeypatch):
    spark_rows = spark.createDataFrame([(1, 23 / 40), (2, 0.125), (3, 1.0)], "host_id long, f double")
    monkeypatch.setattr(core.P, "planted_edges", lambda spark, d: None)
    monkeypatch.setattr(core.P, "planted_predictions", lambda spark, d: None)
    monkeypatch.setattr(core.P, "planted_labels", lambda spark, d: spark_rows.select("host_id", (F.col("host_id") < 3).alias("is_spam")))
    monkeypatch.setattr(core.smooth, "neighbor_mean", lambda *_: spark_rows)
    assert sorted(r.threshold for r in core.threshold_sweep(spark, None).collect()) == [0.13, duckdb.sql("SELECT round(23 / 40, 2)").fetchall()[0][0], 1.0] == [0.13, 0.57, 1.0]
