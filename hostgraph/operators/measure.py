"""Confusion matrices, rates, sweeps, significance and histograms."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.functions.columns import f_measure


def confusion(pred: DataFrame, labels: DataFrame, cut: float = 0.5, groups: tuple[str, ...] = ()) -> DataFrame:
    """a: normal kept, b: normal flagged, c: spam missed, d: spam found; over labelled hosts."""
    joined = pred.join(labels.where("is_spam IS NOT NULL"), "host_id")
    flag, spam = F.col("p") >= cut, F.col("is_spam")
    return joined.groupBy(*groups).agg(F.count_if(~spam & ~flag).alias("a"), F.count_if(~spam & flag).alias("b"), F.count_if(spam & ~flag).alias("c"), F.count_if(spam & flag).alias("d"))


def with_rates(matrix: DataFrame) -> DataFrame:
    """tpr = d / (c + d), fpr = b / (a + b), precision = d / (b + d), f; 0 / 0 counts as 0."""
    share = lambda x, y: F.when(x + y > 0, x / (x + y)).otherwise(F.lit(0.0))
    a, b, c, d = (F.col(x) for x in "abcd")
    return matrix.withColumns({"tpr": share(d, c), "fpr": share(b, a), "precision": share(d, b)}).withColumn("f", f_measure(F.col("tpr"), F.col("precision")))


def rates(pred: DataFrame, labels: DataFrame, cut: float = 0.5, groups: tuple[str, ...] = ()) -> DataFrame:
    held = with_rates(confusion(pred, labels, cut, groups))
    return held.select(*groups, *"abcd", *(F.round(x, 6).alias(x) for x in ("tpr", "fpr", "precision", "f")))


def cv_confusion(pred: DataFrame, labels: DataFrame, cut: float = 0.5) -> DataFrame:
    """One matrix a fold, averaged first; rates come from the averages."""
    return with_rates(confusion(pred, labels, cut, ("fold",)).agg(*(F.avg(x).alias(x) for x in "abcd")))


def threshold_sweep(scores: DataFrame, labels: DataFrame, groups: tuple[str, ...] = ()) -> DataFrame:
    """Rates for each score as the least one that is flagged. Ties of a score are one row before anything is sorted, so a window sees distinct scores alone."""
    joined = scores.join(labels.where("is_spam IS NOT NULL"), "host_id")
    level = joined.groupBy(*groups, "p").agg(F.count_if("is_spam").alias("s"), F.count_if(~F.col("is_spam")).alias("n"))
    down = Window.partitionBy(*groups).orderBy(F.desc("p")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    total = level.groupBy(*groups).agg(F.sum("s").alias("all_s"), F.sum("n").alias("all_n"))
    both = level.join(F.broadcast(total), list(groups)) if groups else level.join(F.broadcast(total))
    summed = both.withColumns({"d": F.sum("s").over(down), "b": F.sum("n").over(down)}).withColumns({"c": F.col("all_s") - F.col("d"), "a": F.col("all_n") - F.col("b")})
    return with_rates(summed).select(*groups, F.col("p").alias("threshold"), "a", "b", "c", "d", "tpr", "fpr", "precision", "f")


def mcnemar(one: DataFrame, two: DataFrame, labels: DataFrame, cut: float = 0.5) -> DataFrame:
    """Hosts that only one of two predictions gets right, and the corrected chi-square (3.841 is significant at .05)."""
    joined = one.select("host_id", (F.col("p") >= cut).alias("x")).join(two.select("host_id", (F.col("p") >= cut).alias("y")), "host_id").join(labels.where("is_spam IS NOT NULL"), "host_id")
    right = lambda c: F.col(c) == F.col("is_spam")
    n = joined.agg(F.count_if(right("x") & ~right("y")).alias("only_first"), F.count_if(~right("x") & right("y")).alias("only_second"))
    b, c = F.col("only_first"), F.col("only_second")
    chi = F.when(b + c > 0, F.pow(F.greatest(F.abs(b - c) - 1, F.lit(0)).cast("double"), 2) / (b + c)).otherwise(F.lit(0.0))
    return n.select("only_first", "only_second", F.round(chi, 6).alias("chi_square"), (chi > 3.841).alias("significant"))


def paired_fold_test(one: DataFrame, two: DataFrame, labels: DataFrame) -> DataFrame:
    """Student's t of the folds' differences in F."""
    f = lambda pred, name: with_rates(confusion(pred, labels, groups=("fold",))).select("fold", F.col("f").alias(name))
    diff = f(one, "x").join(f(two, "y"), "fold").select((F.col("y") - F.col("x")).alias("d"))
    return diff.agg(F.avg("d").alias("mean_gain"), F.count("*").alias("folds"), (F.avg("d") / (F.stddev_samp("d") / F.sqrt(F.count("*")))).alias("t"))


def walk_report(edges: DataFrame, nodes: DataFrame, rounds: int) -> DataFrame:
    """``rounds, edge_passes, edges_read, nodes, state_bytes`` of a walk: a round reads each distinct edge once and keeps an id and a value (16 bytes) a node."""
    n = edges.where("src <> dst").select("src", "dst").distinct().agg(F.count("*").alias("edges"))
    held = nodes.select("node").distinct().agg(F.count("*").alias("nodes"))
    return n.join(held).select(F.lit(rounds).alias("rounds"), F.lit(rounds).alias("edge_passes"), (F.col("edges") * rounds).alias("edges_read"), "nodes", (F.col("nodes") * 16).alias("state_bytes"))


def gain(before: DataFrame, after: DataFrame) -> DataFrame:
    """Relative gain of F and the changes of detection and false alarms, between two one-row tables of rates."""
    b, a = before.select(*(F.col(x).alias(f"{x}_0") for x in ("tpr", "fpr", "f"))), after.select("tpr", "fpr", "f")
    return b.join(a).select(F.round(F.col("f") / F.col("f_0") - 1, 6).alias("f_gain"), F.round(F.col("tpr") - F.col("tpr_0"), 6).alias("tpr_delta"), F.round(F.col("fpr") - F.col("fpr_0"), 6).alias("fpr_delta"))


def total_cost(matrix: DataFrame, r: float) -> DataFrame:
    """r for each missed spam host, 1 for each flagged normal one."""
    return matrix.withColumn("cost", F.lit(float(r)) * F.col("c") + F.col("b"))


def class_histogram(df: DataFrame, column: str, low: float, high: float, bins: int, groups: tuple[str, ...] = ("is_spam",)) -> DataFrame:
    """Hosts of each class by bin (1..bins; 0 and bins + 1: below and above) and their share of the class."""
    n = df.where(F.col(column).isNotNull()).groupBy(*groups, F.width_bucket(column, F.lit(float(low)), F.lit(float(high)), F.lit(bins)).alias("bin")).agg(F.count("*").alias("n"))
    return n.withColumn("share", F.round(F.col("n") / F.sum("n").over(Window.partitionBy(*groups)), 6))


def partition_quality(edges: DataFrame, clusters: DataFrame) -> DataFrame:
    """Cut and inner weight, clusters, and the largest cluster over the mean."""
    own = clusters.select(F.col("host_id").alias("src"), F.col("cluster_id").alias("s"))
    both = edges.join(own, "src").join(own.select(F.col("src").alias("dst"), F.col("s").alias("t")), "dst")
    weight = both.agg(F.sum(F.when(F.col("s") != F.col("t"), F.col("weight")).otherwise(0)).alias("cut"), F.sum(F.when(F.col("s") == F.col("t"), F.col("weight")).otherwise(0)).alias("inside"))
    size = clusters.groupBy("cluster_id").agg(F.count("*").alias("n")).agg(F.count("*").alias("clusters"), F.max("n").alias("largest"), (F.max("n") / F.avg("n")).alias("balance"))
    return weight.join(size)
