"""Random walks with restarts: PageRank, trust, truncated PageRank and propagation share one step."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.functions.columns import ratio
from hostgraph.operators.linkfeat import degrees, simple
from hostgraph.sources.tables import cut


def shares(edges: DataFrame, weighted: bool = False) -> DataFrame:
    """``src, dst, share``: how a node's mass is dealt to its distinct targets. Made once; rounds only move contributions."""
    own = edges.groupBy("src", "dst").agg(F.sum("weight").alias("w")) if weighted else simple(edges).withColumn("w", F.lit(1))
    total = own.groupBy("src").agg(F.sum("w").alias("total"))
    return cut(own.join(total, "src").select("src", "dst", (F.col("w") / F.col("total")).alias("share")))


def start(nodes: DataFrame, dealt: DataFrame) -> DataFrame:
    """Nodes (node, restart) with a flag for those that pass mass on."""
    return cut(nodes.join(dealt.select(F.col("src").alias("node"), F.lit(True).alias("passes")).distinct(), "node", "left").select("node", "restart", F.coalesce("passes", F.lit(False)).alias("passes")))


def walk_step(state: DataFrame, base: DataFrame, dealt: DataFrame, damping: float, groups: tuple[str, ...] = ()) -> DataFrame:
    """One round over (node, value, groups...): pass ``damping`` of each value along the links, restart with the rest; mass that cannot pass restarts, too, so the sum stays what it was."""
    moved = state.join(dealt, state["node"] == dealt["src"]).groupBy(F.col("dst").alias("node"), *groups).agg(F.sum(F.col("value") * F.col("share")).alias("moved"))
    return base.join(moved, ["node", *groups], "left").select("node", *groups, F.coalesce("moved", F.lit(0.0)).alias("moved"), "restart", "passes")


def walk(edges: DataFrame, restart: DataFrame, damping: float = 0.85, rounds: int = 20, weighted: bool = False, tol: float | None = None, history: list[float] | None = None) -> DataFrame:
    """``node, value`` after ``rounds`` rounds from the restart vector (node, restart; sums to 1), or until values change by less than ``tol`` in all."""
    dealt = shares(edges, weighted)
    base = start(restart, dealt)
    state = base.withColumn("value", F.col("restart"))
    for _ in range(rounds):
        passing = state.where("passes").agg(F.coalesce(F.sum("value"), F.lit(0.0))).first()[0]
        moved = walk_step(state.select("node", "value"), base, dealt, damping)
        new = F.lit(damping) * F.col("moved") + F.col("restart") * F.lit(1 - damping * passing)
        after = moved.withColumn("value", new)
        if tol is not None or history is not None:
            both = cut(after.join(state.select("node", F.col("value").alias("before")), "node"))
            delta = both.agg(F.sum(F.abs(F.col("value") - F.col("before")))).first()[0] or 0.0
            state = both
            if history is not None:
                history.append(delta)
            if tol is not None and delta < tol:
                break
        else:
            state = cut(after)
    return state.select("node", "value")


def uniform(nodes: DataFrame, only: DataFrame | None = None) -> DataFrame:
    """A restart vector over all nodes, or over those of ``only``."""
    held = nodes.select("node").distinct()
    if only is not None:
        held = held.join(only.select("node", F.lit(1.0).alias("one")), "node", "left").withColumn("one", F.coalesce("one", F.lit(0.0)))
    else:
        held = held.withColumn("one", F.lit(1.0))
    total = held.agg(F.sum("one")).first()[0]
    return held.select("node", (F.col("one") / F.lit(total or 1.0)).alias("restart"))


def pagerank(edges: DataFrame, nodes: DataFrame, damping: float = 0.85, rounds: int = 20, tol: float | None = None, weighted: bool = False) -> DataFrame:
    return walk(edges, uniform(nodes), damping, rounds, weighted, tol)


def trustrank(edges: DataFrame, nodes: DataFrame, seeds: DataFrame, damping: float = 0.85, rounds: int = 20, tol: float | None = None) -> DataFrame:
    """The same walk, which restarts at trusted seeds only."""
    return walk(edges, uniform(nodes, seeds), damping, rounds, False, tol)


def spam_mass(rank: DataFrame, trust: DataFrame) -> DataFrame:
    """Share of a node's PageRank that is not trusted, and what is (may exceed 1 at seeds)."""
    joined = rank.select("node", F.col("value").alias("pagerank")).join(trust.select("node", F.col("value").alias("trust")), "node")
    return joined.select("node", "pagerank", "trust", ratio(F.col("pagerank") - F.col("trust"), F.col("pagerank")).alias("spam_mass"), ratio(F.col("trust"), F.col("pagerank")).alias("non_spam_mass"))


def truncated_pagerank(edges: DataFrame, nodes: DataFrame, levels: tuple[int, ...] = (1, 2, 3, 4), damping: float = 0.85, rounds: int = 20) -> DataFrame:
    """``node, t1, t2, ...``: PageRank without what arrives over paths of at most T links. One walk of path contributions serves all T; the sum is scaled to that of all path lengths."""
    dealt = shares(edges)
    base = start(uniform(nodes), dealt)
    state = base.withColumn("value", F.col("restart") * F.lit(1 - damping))
    totals = [F.lit(0.0)] * len(levels)
    state = cut(state.withColumns({f"t{t}": v for t, v in zip(levels, totals, strict=True)}))
    for k in range(1, rounds + 1):
        moved = walk_step(state.select("node", "value"), base, dealt, damping).select("node", (F.col("moved") * damping).alias("next"))
        state = cut(state.join(moved, "node").select("node", F.col("next").alias("value"), *((F.col(f"t{t}") + F.when(F.lit(k > t), F.col("next")).otherwise(0.0)).alias(f"t{t}") for t in levels)))
    return state.select("node", *(f"t{t}" for t in levels))


def pagerank_features(edges: DataFrame, rank: DataFrame) -> DataFrame:
    """A node's PageRank beside its degrees and the PageRank of its in-neighbours: 11 values."""
    near = simple(edges).join(rank.select(F.col("node").alias("src"), "value"), "src").groupBy(F.col("dst").alias("node")).agg(F.avg("value").alias("nbr_avg"), F.stddev_pop("value").alias("nbr_std"), F.max("value").alias("nbr_max"))
    v = F.col("value")
    held = rank.join(degrees(edges), "node", "left").join(near, "node", "left")
    above = held.agg(F.max("value").alias("top"))
    return held.join(F.broadcast(above)).select(
        "node", v.alias("pagerank"), F.log(v).alias("log_pagerank"), ratio(v, F.col("in_degree")).alias("by_in"), ratio(v, F.col("out_degree")).alias("by_out"),
        "nbr_avg", "nbr_std", "nbr_max", ratio(F.col("nbr_std"), v).alias("std_by_value"), ratio(F.col("nbr_avg"), v).alias("avg_by_value"), F.log(F.col("nbr_avg")).alias("log_nbr_avg"), (v / F.col("top")).alias("share_of_top"),
    )
