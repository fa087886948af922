"""Labels from assessors and trusted domains, and trusted seeds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def reconcile_labels(votes: DataFrame, min_votes: int = 2, borderline: str = "drop", key: str = "doc_id") -> DataFrame:
    """Hosts on which all of ``min_votes`` or more assessors agree. A verdict 'borderline' is no class: it is dropped, or counts as the class named."""
    if borderline != "drop":
        votes = votes.withColumn("verdict", F.when(F.col("verdict") == "borderline", borderline).otherwise(F.col("verdict")))
    agreed = votes.groupBy(F.col(key).alias("host_id")).agg(F.count("*").alias("votes"), F.min("verdict").alias("low"), F.max("verdict").alias("high"))
    return agreed.where((F.col("votes") >= min_votes) & (F.col("low") == F.col("high")) & (F.col("low") != "borderline")).select("host_id", (F.col("low") == "spam").alias("is_spam"))


def whitelist_labels(hosts: DataFrame, suffixes: list[str]) -> DataFrame:
    """Hosts under a trusted domain suffix are normal. ``suffixes`` is a parameter list of at most a few thousand names."""
    trusted = hosts.sparkSession.createDataFrame([(s,) for s in suffixes], "suffix string")
    return hosts.join(F.broadcast(trusted), F.col("host").endswith(F.col("suffix")), "left_semi").select(F.col("host").alias("host_id"), F.lit(False).alias("is_spam")).distinct()


def union_labels(assessed: DataFrame, trusted: DataFrame) -> DataFrame:
    """Both sources; an assessor's label wins."""
    return assessed.unionByName(trusted.join(assessed, "host_id", "left_anti"))


def label_census(hosts: DataFrame, labels: DataFrame) -> DataFrame:
    joined = hosts.join(labels, "host_id", "left")
    return joined.agg(
        F.count("*").alias("hosts"), F.count("is_spam").alias("labelled"), F.count_if(F.col("is_spam")).alias("spam"),
        F.round(F.count_if(F.col("is_spam")) / F.count("is_spam"), 6).alias("spam_share"),
    )


def pick_seeds(nodes: DataFrame, directory: DataFrame, spam: DataFrame, n: int, key: int = 40503) -> DataFrame:
    """n directory nodes in the order of an integer hash, known spam left out. The top n is a sampling parameter."""
    held = nodes.join(directory, "node", "left_semi").join(spam, "node", "left_anti")
    return held.orderBy((F.col("node") * key) % 1000003, "node").limit(n).select("node")
