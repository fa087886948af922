"""Degrees and what follows from them, and the vector of link features."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.functions.columns import ratio
from hostgraph.operators.graph import nodes


def simple(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").distinct()


def degrees(edges: DataFrame, multi: bool = False) -> DataFrame:
    """``node, in_degree, out_degree`` by distinct neighbours, or by parallel links. One pass: each link is a half-link at either end."""
    own = edges if multi else simple(edges)
    ends = own.select(F.inline(F.array(F.struct(F.col("src").alias("node"), F.lit(0).alias("i"), F.lit(1).alias("o")), F.struct(F.col("dst").alias("node"), F.lit(1).alias("i"), F.lit(0).alias("o")))))
    return ends.groupBy("node").agg(F.sum("i").alias("in_degree"), F.sum("o").alias("out_degree"))


def neighbor_degrees(edges: DataFrame) -> DataFrame:
    """Mean in- and out-degree of a node's in- and out-neighbours."""
    own, deg = simple(edges), degrees(edges)
    side = lambda at, far: own.join(deg, own[far] == deg["node"]).groupBy(F.col(at).alias("id"))
    ins = side("dst", "src").agg(F.avg("in_degree").alias("in_nbr_in"), F.avg("out_degree").alias("in_nbr_out"), F.sum("out_degree").cast("double").alias("in_nbr_out_sum"))
    outs = side("src", "dst").agg(F.avg("in_degree").alias("out_nbr_in"), F.avg("out_degree").alias("out_nbr_out"))
    return nodes(edges).withColumnRenamed("node", "id").join(ins, "id", "left").join(outs, "id", "left").withColumnRenamed("id", "node")


def reciprocity(edges: DataFrame) -> DataFrame:
    """Out-links that are returned: number and share."""
    own = simple(edges)
    back = own.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(1).alias("back"))
    return own.join(back, ["src", "dst"], "left").groupBy(F.col("src").alias("node")).agg(F.count("back").alias("returned"), (F.count("back") / F.count("*")).alias("returned_share"))


def assortativity(edges: DataFrame, kind: str = "total") -> DataFrame:
    """A node's degree over the mean degree of its neighbours in either direction; kind: in, out or total."""
    deg = degrees(edges).select("node", {"in": F.col("in_degree"), "out": F.col("out_degree"), "total": F.col("in_degree") + F.col("out_degree")}[kind].alias("degree"))
    own = simple(edges)
    both = own.union(own.select("dst", "src")).distinct()
    near = both.join(deg.select(F.col("node").alias("dst"), F.col("degree").alias("d")), "dst").groupBy(F.col("src").alias("node")).agg(F.avg("d").alias("near"))
    return deg.join(near, "node").select("node", ratio(F.col("degree"), F.col("near")).alias(f"assortativity_{kind}"))


def link_vector(edges: DataFrame, rank: DataFrame, trust: DataFrame, truncated: DataFrame, supporters: DataFrame, same_group: DataFrame | None = None) -> DataFrame:
    """63 features a node: 16 of degree, 11 of PageRank, 4 of trust, 16 of truncated PageRank and 16 of supporters.

    ``rank``, ``trust``: node, value; ``truncated``: node, t1..t4; ``supporters``: node, n1..n4.
    """
    log = lambda c: F.log(c + F.lit(1.0))
    own = simple(edges)
    state = rank.select("node", F.col("value").alias("pr")).join(trust.select("node", F.col("value").alias("tr")), "node", "left")
    state = state.join(degrees(edges), "node", "left").join(neighbor_degrees(edges), "node", "left").join(reciprocity(edges), "node", "left")
    for kind in ("in", "out", "total"):
        state = state.join(assortativity(edges, kind), "node", "left")
    near = own.join(rank.select(F.col("node").alias("src"), "value"), "src").groupBy(F.col("dst").alias("node")).agg(F.avg("value").alias("pr_avg"), F.stddev_pop("value").alias("pr_std"), F.max("value").alias("pr_max"))
    state = state.join(near, "node", "left").join(truncated, "node", "left").join(supporters, "node", "left")
    if same_group is not None:
        state = state.join(same_group, "node", "left")
    zero = lambda name: F.coalesce(F.col(name), F.lit(0)).cast("double")
    i, o, pr, tr = zero("in_degree"), zero("out_degree"), F.col("pr"), zero("tr")
    total = F.col("pr_total")
    columns = {
        "in_degree": i, "out_degree": o, "log_in": log(i), "log_out": log(o), "in_out_ratio": ratio(i, o), "same_group_share": zero("same_share") if same_group is not None else F.lit(0.0),
        "in_nbr_in": zero("in_nbr_in"), "in_nbr_out": zero("in_nbr_out"), "out_nbr_in": zero("out_nbr_in"), "out_nbr_out": zero("out_nbr_out"), "in_nbr_out_sum": zero("in_nbr_out_sum"),
        "returned": zero("returned"), "returned_share": zero("returned_share"), "assortativity_in": zero("assortativity_in"), "assortativity_out": zero("assortativity_out"), "assortativity_total": zero("assortativity_total"),
        "pagerank": pr, "log_pagerank": F.log(pr), "pagerank_by_in": ratio(pr, i), "pagerank_by_out": ratio(pr, o), "pagerank_nbr_avg": zero("pr_avg"), "pagerank_nbr_std": zero("pr_std"), "pagerank_nbr_max": zero("pr_max"),
        "pagerank_std_by_value": ratio(zero("pr_std"), pr), "pagerank_avg_by_value": ratio(zero("pr_avg"), pr), "log_pagerank_nbr_avg": log(zero("pr_avg")), "pagerank_share": ratio(pr, total),
        "trust": tr, "log_trust": log(tr), "trust_by_pagerank": ratio(tr, pr), "spam_mass": ratio(pr - tr, pr),
    }
    for t in (1, 2, 3, 4):
        before = pr if t == 1 else F.col(f"t{t - 1}")
        columns |= {f"truncated_{t}": zero(f"t{t}"), f"truncated_{t}_by_pagerank": ratio(zero(f"t{t}"), pr), f"truncated_{t}_by_previous": ratio(zero(f"t{t}"), before), f"truncated_{t}_by_in": ratio(zero(f"t{t}"), i)}
    for d in (1, 2, 3, 4):
        growth = [ratio(zero(f"n{k}"), zero(f"n{k - 1}") if k > 1 else F.lit(1.0)) for k in range(1, d + 1)]
        columns |= {f"supporters_{d}": zero(f"n{d}"), f"supporters_{d}_growth": growth[-1], f"bottleneck_{d}": F.least(*growth) if d > 1 else growth[0], f"supporters_{d}_by_pagerank": ratio(zero(f"n{d}"), pr)}
    totals = rank.agg(F.sum("value").alias("pr_total"))
    return state.join(F.broadcast(totals)).select("node", *(F.coalesce(c, F.lit(0.0)).alias(name) for name, c in columns.items()))
