"""How classes lie in the graph: spam shares among the hosts around a host."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def spam_fraction(edges: DataFrame, labels: DataFrame, side: str = "out") -> DataFrame:
    """``host_id, fraction``: spam share among the labelled hosts that a host links to (out) or that link to it (in)."""
    at, far = ("src", "dst") if side == "out" else ("dst", "src")
    known = labels.where("is_spam IS NOT NULL").select(F.col("host_id").alias(far), "is_spam")
    return edges.select("src", "dst").distinct().join(known, far).groupBy(F.col(at).alias("host_id")).agg((F.count_if("is_spam") / F.count("*")).alias("fraction"))
