"""Clusters of hosts and what their members' predictions say together."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.operators import graph
from hostgraph.sources.tables import cut


def partition_components(edges: DataFrame, nodes: DataFrame, min_weight: int) -> DataFrame:
    """``host_id, cluster_id``: components of what is left without light edges. Scales where a balanced partition does not."""
    kept = graph.prune(graph.symmetric(edges), min_weight)
    return graph.components(kept, nodes).select(F.col("node").alias("host_id"), F.col("component").alias("cluster_id"))


def partition_multilevel(edges: DataFrame, nodes: DataFrame, m: int, slack: float = 1.03, rounds: int = 12, refine: int = 2) -> DataFrame:
    """``host_id, cluster_id`` with about m clusters of at most slack * hosts / m members (at least 2).

    Each round merges pairs of clusters that are each other's heaviest neighbour and fit together, until m clusters are
    left or nothing merges; clusters that still exceed m in number are then joined with others that fit, smallest first by
    rank. Refinement moves border hosts to the neighbouring cluster that they have more weight to, by alternate parity
    of their ids, while the target has room.
    """
    own = cut(graph.undirected(edges))
    members = cut(nodes.select(F.col("node").alias("host_id"), F.col("node").alias("cluster_id")))
    hosts = members.count()
    cap = max(2, int(slack * -(-hosts // m)))
    for _ in range(rounds):
        size = members.groupBy("cluster_id").agg(F.count("*").alias("n"))
        if size.count() <= m:
            break
        level = between(own, members)
        both = level.select(F.col("s").alias("at"), F.col("t").alias("to"), "w").unionByName(level.select(F.col("t").alias("at"), F.col("s").alias("to"), "w"))
        sized = both.join(size.select(F.col("cluster_id").alias("at"), F.col("n").alias("x")), "at").join(size.select(F.col("cluster_id").alias("to"), F.col("n").alias("y")), "to").where(F.col("x") + F.col("y") <= cap)
        # a hash that both ends share breaks ties, so that many equal weights still give mutual choices
        tie = F.xxhash64(F.least("at", "to"), F.greatest("at", "to"))
        best = cut(sized.groupBy("at").agg(F.max_by("to", F.struct("w", tie.alias("h"))).alias("to")))
        back = best.select(F.col("at").alias("to"), F.col("to").alias("at"))
        merge = best.join(back, ["at", "to"]).where("to < at").select(F.col("at").alias("cluster_id"), F.col("to").alias("into"))
        if not merge.limit(1).count():
            break
        members = cut(members.join(merge, "cluster_id", "left").select("host_id", F.coalesce("into", "cluster_id").alias("cluster_id")))
    members = fill(members, m, cap)
    for parity in range(refine):
        members = cut(moved(own, members, cap, parity % 2))
    return members


def between(own: DataFrame, members: DataFrame) -> DataFrame:
    """Weights between clusters s < t."""
    u = members.select(F.col("host_id").alias("u"), F.col("cluster_id").alias("s"))
    v = members.select(F.col("host_id").alias("v"), F.col("cluster_id").alias("t"))
    ends = own.join(u, "u").join(v, "v").where("s <> t")
    return ends.groupBy(F.least("s", "t").alias("s"), F.greatest("s", "t").alias("t")).agg(F.sum("weight").alias("w"))


def fill(members: DataFrame, m: int, cap: int) -> DataFrame:
    """Joins the smallest clusters into groups while there are over m: runs of the size order are cut where their sizes pass half the cap."""
    size = members.groupBy("cluster_id").agg(F.count("*").alias("n"))
    if size.count() <= m:
        return members
    # clusters of one size are alike, so a plan by size suffices: k clusters of size n share a group
    alike = size.withColumn("k", F.floor(F.lit(cap) / F.col("n"))).withColumn("part", F.pmod(F.xxhash64("cluster_id"), F.lit(64)))
    order = alike.withColumn("r", F.row_number().over(Window.partitionBy("n", "part").orderBy("cluster_id")) - 1)
    groups = order.withColumn("g", F.floor(F.col("r") / F.greatest("k", F.lit(1)))).withColumn("into", F.min("cluster_id").over(Window.partitionBy("n", "part", "g")))
    return cut(members.join(groups.select("cluster_id", "into"), "cluster_id").select("host_id", F.col("into").alias("cluster_id")))


def moved(own: DataFrame, members: DataFrame, cap: int, parity: int) -> DataFrame:
    """Hosts of one parity move to the cluster they have most weight to, if that is more than to their own and there is room."""
    both = own.select(F.col("u").alias("host_id"), F.col("v").alias("far"), "weight").unionByName(own.select(F.col("v").alias("host_id"), F.col("u").alias("far"), "weight"))
    to = both.join(members.select(F.col("host_id").alias("far"), F.col("cluster_id").alias("to")), "far").groupBy("host_id", "to").agg(F.sum("weight").alias("w"))
    here = to.join(members, "host_id")
    pull = here.groupBy("host_id", "cluster_id").agg(F.max(F.when(F.col("to") == F.col("cluster_id"), F.col("w")).otherwise(0)).alias("inner"), F.max(F.when(F.col("to") != F.col("cluster_id"), F.struct("w", "to"))).alias("best"))
    want = pull.where((F.col("best.w") > F.col("inner")) & (F.pmod(F.xxhash64("host_id"), F.lit(2)) == parity)).select("host_id", F.col("best.to").alias("to"), (F.col("best.w") - F.col("inner")).alias("gain"))
    size = members.groupBy(F.col("cluster_id").alias("to")).agg(F.count("*").alias("n"))
    room = want.join(size, "to").withColumn("r", F.row_number().over(Window.partitionBy("to").orderBy(F.desc("gain"), "host_id"))).where(F.col("r") + F.col("n") <= cap).select("host_id", "to")
    return members.join(room, "host_id", "left").select("host_id", F.coalesce("to", "cluster_id").alias("cluster_id"))


def cluster_spamicity(pred: DataFrame, clusters: DataFrame) -> DataFrame:
    """Mean prediction and size of each cluster; hosts without a prediction count for the size alone."""
    return clusters.join(pred, "host_id", "left").groupBy("cluster_id").agg(F.avg("p").alias("spamicity"), F.count("*").alias("size"))


def relative_cut(edges: DataFrame, clusters: DataFrame) -> DataFrame:
    """Weight that leaves a cluster over the weight inside it; infinite without any inside."""
    own = graph.undirected(edges)
    both = own.select(F.col("u").alias("host_id"), F.col("v").alias("far"), "weight").unionByName(own.select(F.col("v").alias("host_id"), F.col("u").alias("far"), "weight"))
    ends = both.join(clusters, "host_id").join(clusters.select(F.col("host_id").alias("far"), F.col("cluster_id").alias("other")), "far")
    n = ends.groupBy("cluster_id").agg(F.sum(F.when(F.col("cluster_id") != F.col("other"), F.col("weight")).otherwise(0)).alias("leaving"), (F.sum(F.when(F.col("cluster_id") == F.col("other"), F.col("weight")).otherwise(0)) / 2).cast("long").alias("inside"))
    return n.select("cluster_id", "leaving", "inside", F.when(F.col("inside") > 0, F.col("leaving") / F.col("inside")).otherwise(F.lit(float("inf"))).alias("relative_cut"))


def cluster_vote(pred: DataFrame, clusters: DataFrame, t_low: float = 0.10, t_high: float = 0.60, min_size: int = 0, max_cut: float | None = None, edges: DataFrame | None = None) -> DataFrame:
    """A cluster with mean p at most ``t_low`` becomes all normal, at least ``t_high`` all spam, else stays; a mean that meets both stays, too. With ``min_size`` or ``max_cut`` only such clusters vote."""
    mean = cluster_spamicity(pred, clusters)
    votes = F.col("size") >= min_size
    if max_cut is not None:
        mean = mean.join(relative_cut(edges, clusters).select("cluster_id", "relative_cut"), "cluster_id", "left")
        votes = votes & (F.coalesce("relative_cut", F.lit(float("inf"))) <= max_cut)
    s = F.col("spamicity")
    verdict = F.when(~votes, None).when((s <= t_low) & (s >= t_high), None).when(s <= t_low, F.lit(0.0)).when(s >= t_high, F.lit(1.0))
    joined = pred.join(clusters, "host_id", "left").join(mean.select("cluster_id", verdict.alias("verdict")), "cluster_id", "left")
    return joined.select(*(x for x in pred.columns if x != "p"), F.coalesce("verdict", "p").alias("p"))
