"""Connected components of links between 64-bit nodes, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.llm.common import free, stored


def components(links: DataFrame) -> DataFrame:
    """``node, root``, stored, for the ends of ``links`` (a, b): the least node that is reachable, by alternating large and small stars.

    Each round hangs a node's larger neighbours, then its smaller ones, on the least; the forest is flat after a number of
    rounds that grows with the logarithm of the longest path. Group-bys are pre-aggregated; nothing but one count is collected.
    """
    edges = stored(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).withColumn("m", F.least("a", "m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        smallest = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(smallest, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(smallest.select("a", F.col("m").alias("b"))).distinct()
        small = stored(small)
        roots = small.select("b").distinct()
        # flat when every node hangs on one other, on which no other node hangs
        forked = small.groupBy("a").agg(F.count("*").alias("n")).where("n > 1").select("a")
        deep = small.select("a").join(roots.select(F.col("b").alias("a")), "a", "left_semi")
        if not forked.unionByName(deep).limit(1).count():
            out = stored(small.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(roots.select(F.col("b").alias("node"), F.col("b").alias("root"))))
            free(edges, small)
            return out
        free(edges)
        edges = small
