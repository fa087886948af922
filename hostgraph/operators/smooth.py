"""Propagation of predictions by walks, neighbour means for stacking, and thresholds learned on training folds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.operators import graph, measure
from hostgraph.operators.rank import shares, start, walk, walk_step
from hostgraph.sources.tables import cut


def restart_vector(pred: DataFrame, nodes: DataFrame, mark: float = 0.5) -> DataFrame:
    """Restart chances: predicted spamicity over the hosts marked spam, scaled to 1."""
    held = nodes.join(pred.select(F.col("host_id").alias("node"), "p"), "node", "left").select("node", F.when(F.col("p") >= mark, F.col("p")).otherwise(F.lit(0.0)).alias("p"))
    total = held.agg(F.sum("p")).first()[0]
    return held.select("node", (F.col("p") / F.lit(total or 1.0)).alias("restart"))


def directed(edges: DataFrame, direction: str) -> DataFrame:
    return {"forward": lambda: edges, "backward": lambda: graph.transpose(edges), "both": lambda: graph.symmetric(edges)}[direction]()


def propagate(edges: DataFrame, pred: DataFrame, nodes: DataFrame, alpha: float = 0.3, rounds: int = 10, direction: str = "both", weighted: bool = False, tol: float | None = None, history: list[float] | None = None) -> DataFrame:
    """``node, value`` of a walk that restarts at predicted spam and follows a link with chance alpha."""
    return walk(directed(edges, direction), restart_vector(pred, nodes), alpha, rounds, weighted, tol, history)


def alpha_sweep(edges: DataFrame, pred: DataFrame, nodes: DataFrame, alphas: tuple[float, ...] = (0.1, 0.2, 0.3), rounds: int = 10, direction: str = "both") -> DataFrame:
    """``alpha, node, value``: all alphas in one walk, alpha being part of the key. ``alphas`` is a short parameter list."""
    dealt = shares(directed(edges, direction))
    base = start(restart_vector(pred, nodes), dealt).select("*", F.explode(F.array(*(F.lit(a) for a in alphas))).alias("alpha"))
    base = cut(base)
    state = base.withColumn("value", F.col("restart"))
    for _ in range(rounds):
        passing = state.where("passes").groupBy("alpha").agg(F.sum("value").alias("passing"))
        moved = walk_step(state.select("node", "alpha", "value"), base, dealt, 1.0, ("alpha",)).join(F.broadcast(passing), "alpha", "left")
        value = F.col("alpha") * F.col("moved") + F.col("restart") * (1 - F.col("alpha") * F.coalesce("passing", F.lit(0.0)))
        state = cut(moved.select("node", "alpha", "restart", "passes", value.alias("value")))
    return state.select("alpha", "node", "value")


def learn_threshold(scores: DataFrame, labels: DataFrame) -> DataFrame:
    """For each fold the score cut with the best F on the other folds (the higher cut on ties); ``scores``: host_id, p, fold. Labels of a fold never meet its own cut."""
    known = scores.join(labels.where("is_spam IS NOT NULL").select("host_id"), "host_id", "left_semi")
    each = known.select("fold").distinct().select(F.col("fold").alias("test_fold"))
    train = known.join(F.broadcast(each), F.col("fold") != F.col("test_fold")).select("host_id", "p", "test_fold")
    sweep = measure.threshold_sweep(train, labels, ("test_fold",))
    return sweep.groupBy(F.col("test_fold").alias("fold")).agg(F.max_by("threshold", F.struct(F.round("f", 9), "threshold")).alias("cut"))


def apply_threshold(scores: DataFrame, cuts: DataFrame) -> DataFrame:
    return scores.join(F.broadcast(cuts), "fold").select("host_id", (F.col("p") >= F.col("cut")).cast("double").alias("p"), "fold")


def related(edges: DataFrame, relation: str) -> DataFrame:
    """``host_id, nbr``: hosts that link to a host (in), that it links to (out), or either, each once."""
    out = edges.select(F.col("src").alias("host_id"), F.col("dst").alias("nbr"))
    back = edges.select(F.col("dst").alias("host_id"), F.col("src").alias("nbr"))
    return {"out": out, "in": back, "both": out.union(back)}[relation].where("host_id <> nbr").distinct()


def neighbor_mean(edges: DataFrame, pred: DataFrame, relation: str = "both") -> DataFrame:
    """``host_id, f``: mean prediction of the related hosts that have one; a host without any gets its own."""
    near = related(edges, relation).join(pred.select(F.col("host_id").alias("nbr"), F.col("p").alias("q")), "nbr").groupBy("host_id").agg(F.avg("q").alias("f"))
    return pred.select("host_id", "p").join(near, "host_id", "left").select("host_id", F.coalesce("f", "p").alias("f"))
