"""Summaries of large hosts, usable hosts, home and top pages."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.sources.tables import cut


def bfs_summary(pages: DataFrame, links: DataFrame, home: DataFrame, max_pages: int = 400, max_depth: int = 20) -> DataFrame:
    """``page_id, host_id, depth``: the first ``max_pages`` pages of each host, breadth first from its home page over links within the host."""
    hosts = pages.select("page_id", "host_id")
    own = links.join(hosts.select(F.col("page_id").alias("src"), F.col("host_id").alias("h")), "src").join(hosts.select(F.col("page_id").alias("dst"), F.col("host_id").alias("g")), "dst").where("h = g").select("src", "dst").distinct()
    own = cut(own)
    seen = cut(home.select("page_id", "host_id", F.lit(0).alias("depth")))
    edge = seen
    order = Window.partitionBy("host_id").orderBy("depth", "page_id")
    for depth in range(1, max_depth + 1):
        step = edge.join(own, edge["page_id"] == own["src"]).select(F.col("dst").alias("page_id"), "host_id", F.lit(depth).alias("depth")).distinct()
        edge = cut(step.join(seen, "page_id", "left_anti").select("page_id", "host_id", "depth"))
        if not edge.limit(1).count():
            break
        seen = cut(seen.unionByName(edge).withColumn("r", F.row_number().over(order)).where(F.col("r") <= max_pages).drop("r"))
        edge = edge.join(seen.select("page_id"), "page_id", "left_semi")
    return seen


def anchor_pages(pages: DataFrame, rank: DataFrame) -> DataFrame:
    """Each host's home page (shortest URL, least id) and page of highest rank (least id on ties); ``pages``: page_id, host_id, url."""
    held = pages.join(rank.select(F.col("node").alias("page_id"), F.col("value").alias("rank")), "page_id", "left")
    return held.groupBy("host_id").agg(
        F.min_by("page_id", F.struct(F.length("url"), "page_id")).alias("home_page"),
        F.max_by("page_id", F.struct(F.coalesce("rank", F.lit(0.0)), -F.col("page_id"))).alias("top_page"),
        F.count("*").alias("n_pages"),
    )


def usable_hosts(anchors: DataFrame, summary: DataFrame) -> DataFrame:
    """Hosts whose home page and top page are both in the summary."""
    home = anchors.join(summary.select(F.col("page_id").alias("home_page")), "home_page", "left_semi")
    return home.join(summary.select(F.col("page_id").alias("top_page")), "top_page", "left_semi").select("host_id", "home_page", "top_page", "n_pages")
