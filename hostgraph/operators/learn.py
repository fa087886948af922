"""Cost-sensitive trees, bags with a hard vote, trees as SQL expressions, and out-of-fold predictions."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.ml.classification import DecisionTreeClassifier, GBTClassifier, LogisticRegression, NaiveBayes, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.sources.tables import cut


def assembled(df: DataFrame, features: list[str], r: float = 1.0) -> DataFrame:
    """Vectors, labels and weights (r for spam) of labelled rows; NULL features count as 0."""
    filled = df.select("host_id", *(c for c in ("is_spam", "fold") if c in df.columns), *(F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(c) for c in features))
    out = VectorAssembler(inputCols=features, outputCol="features").transform(filled)
    if "is_spam" in df.columns:
        out = out.withColumns({"label": F.col("is_spam").cast("double"), "weight": F.when(F.col("is_spam"), F.lit(float(r))).otherwise(F.lit(1.0))})
    return out


def fit_tree(df: DataFrame, features: list[str], r: float = 1.0, depth: int = 5, mode: str = "weight"):
    """An entropy tree. ``weight``: spam rows weigh r while it grows; ``min_cost``: it grows plainly and decisions use ``cost_cut(r)``."""
    tree = DecisionTreeClassifier(impurity="entropy", maxDepth=depth, minInstancesPerNode=2, minInfoGain=1e-4, weightCol="weight", seed=7)
    return tree.fit(assembled(df, features, r if mode == "weight" else 1.0).where("is_spam IS NOT NULL"))


def cost_cut(r: float) -> float:
    """The spamicity at which flagging costs no more than missing."""
    return 1 / (1 + r)


def fit_bag(df: DataFrame, features: list[str], r: float = 30.0, bags: int = 10, depth: int = 5, seed: int = 7):
    """Trees on bootstrap sets, all features at each split, grown in one job."""
    forest = RandomForestClassifier(numTrees=bags, featureSubsetStrategy="all", bootstrap=True, impurity="entropy", maxDepth=depth, minInstancesPerNode=2, weightCol="weight", seed=seed)
    return forest.fit(assembled(df, features, r).where("is_spam IS NOT NULL"))


def fit_exact_bag(df: DataFrame, features: list[str], r: float = 30.0, bags: int = 10, depth: int = 5, mode: str = "weight") -> list:
    """Trees on bootstrap sets of exactly the original size; ``bag_vote`` takes the list as it takes a forest."""
    drawn = cut(bootstrap_rows(df.where("is_spam IS NOT NULL"), bags))
    return [fit_tree(drawn.where(F.col("bag") == k), features, r, depth, mode) for k in range(bags)]


def bootstrap_rows(df: DataFrame, bags: int, key: str = "host_id") -> DataFrame:
    """Exact bootstrap sets: for each bag as many draws with replacement as there are rows, by integer hash, so alike on any cluster."""
    numbered = df.withColumn("nth", F.row_number().over(Window.orderBy(key)) - 1)
    n = df.count()
    draws = df.sparkSession.range(n * bags).select(F.floor(F.col("id") / F.lit(n)).cast("int").alias("bag"), F.pmod(F.xxhash64("id"), F.lit(n)).cast("int").alias("nth"))
    return draws.join(numbered, "nth").drop("nth")


def node_expr(lines: list[str], names: list[str], leaf: Callable[[str], str]) -> str:
    """One tree of a model's debug text as nested CASE expressions."""
    line = lines.pop(0).strip()
    if m := re.match(r"Predict: (\S+)", line):
        return leaf(m[1])
    m = re.match(r"If \(feature (\d+) (<=|in) (.+)\)$", line)
    test = f"`{names[int(m[1])]}` <= {m[3]}D" if m[2] == "<=" else f"`{names[int(m[1])]}` IN ({m[3].strip('{}')})"
    yes = node_expr(lines, names, leaf)
    lines.pop(0)  # Else
    no = node_expr(lines, names, leaf)
    return f"CASE WHEN {test} THEN {yes} ELSE {no} END"


def tree_exprs(model, names: list[str]) -> list[str]:
    """Each tree of a tree or forest model as a SQL expression of its class (0.0 or 1.0), so that scoring is generated code and needs no vectors."""
    lines = model.toDebugString.split("\n")
    starts = [k for k, x in enumerate(lines) if re.match(r"\s*Tree \d+", x)] or [0]
    out = []
    for k, at in enumerate(starts):
        stop = starts[k + 1] if k + 1 < len(starts) else len(lines)
        out.append(node_expr([x for x in lines[at + 1 : stop] if x.strip()], names, lambda v: f"{float(v)}D"))
    return out


def bag_vote(model, df: DataFrame, features: list[str]) -> DataFrame:
    """``host_id, p``: share of trees whose class is spam (each tree one vote)."""
    filled = df.select("host_id", *(F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(c) for c in features))
    trees = [tree for one in (model if isinstance(model, list) else [model]) for tree in tree_exprs(one, features)]
    votes = sum((F.expr(t) for t in trees[1:]), F.expr(trees[0]))
    return filled.select("host_id", (votes / len(trees)).alias("p"))


def tree_score(model, df: DataFrame, features: list[str]) -> DataFrame:
    """``host_id, p``: the leaf's spam share."""
    return model.transform(assembled(df.drop("is_spam"), features)).select("host_id", vector_to_array("probability")[1].alias("p"))


def fit_other(df: DataFrame, features: list[str], kind: str = "logistic"):
    """Other learners: logistic, bayes (on magnitudes) or boosted."""
    own = assembled(df, features).where("is_spam IS NOT NULL")
    learner = {"logistic": lambda: LogisticRegression(maxIter=30, regParam=1e-3, weightCol="weight"), "bayes": lambda: NaiveBayes(modelType="gaussian", weightCol="weight"), "boosted": lambda: GBTClassifier(maxIter=10, maxDepth=3, weightCol="weight", seed=7)}[kind]()
    return learner.fit(own)


def tree_usage(model, names: list[str], content: set[str]) -> dict[str, int]:
    """Distinct features that a model's splits use, how many of them are of content, and nodes in all."""
    used = {names[int(x)] for x in re.findall(r"If \(feature (\d+) ", model.toDebugString)}
    nodes = model.totalNumNodes if hasattr(model, "totalNumNodes") else model.numNodes
    return {"features": len(used), "content": len(used & content), "nodes": nodes}


def information_gain(df: DataFrame, features: list[str], bins: int = 32) -> DataFrame:
    """``feature, gain``: bits about the label in each feature's bins of equal width between its least and largest value. One unpivot, two group-bys."""
    known = df.where("is_spam IS NOT NULL")
    long = known.select("is_spam", F.inline(F.array(*(F.struct(F.lit(c).alias("feature"), F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias("v")) for c in features))))
    edges = long.groupBy("feature").agg(F.min("v").alias("low"), F.max("v").alias("high"))
    at = F.when(F.col("high") > F.col("low"), F.least(F.floor((F.col("v") - F.col("low")) / (F.col("high") - F.col("low")) * bins), F.lit(bins - 1))).otherwise(F.lit(0))
    cells = long.join(F.broadcast(edges), "feature").groupBy("feature", at.alias("bin")).agg(F.count_if("is_spam").alias("s"), F.count("*").alias("n"))
    h = lambda s, n: F.when((s > 0) & (s < n), -(s / n) * F.log2(s / n) - ((n - s) / n) * F.log2((n - s) / n)).otherwise(F.lit(0.0))
    s, n = F.col("s"), F.col("n")
    whole = cells.groupBy("feature").agg(F.sum("s").alias("ts"), F.sum("n").alias("tn"), F.sum(n * h(s, n)).alias("inner"))
    return whole.select("feature", F.round(h(F.col("ts"), F.col("tn")) - F.col("inner") / F.col("tn"), 6).alias("gain"))


def oof_predictions(df: DataFrame, fit: Callable[[DataFrame], Callable[[DataFrame], DataFrame]], folds: int = 10) -> DataFrame:
    """``host_id, p, fold``: labelled hosts are scored by the model that never saw their fold; hosts without a label by a model of all labels.

    ``fit`` takes labelled rows and returns a scorer of rows. The scores are one union of as many small plans as there are folds.
    A labelled row whose fold is not one of range(folds) is an error: it would get no score.
    """
    held = cut(df)
    known = held.where("is_spam IS NOT NULL")
    if stray := known.where(F.col("fold").isNull() | ~F.col("fold").between(0, folds - 1)).select("fold").first():
        raise ValueError(f"a labelled row is in fold {stray['fold']}, outside range({folds})")
    parts = [fit(known.where(F.col("fold") != k))(known.where(F.col("fold") == k)).withColumn("fold", F.lit(k)) for k in range(folds)]
    rest = held.where("is_spam IS NULL")
    if rest.limit(1).count():
        parts.append(fit(known)(rest).join(rest.select("host_id", "fold"), "host_id"))
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def stack(df: DataFrame, features: list[str], edges: DataFrame, labels: DataFrame, fit, passes: int = 1, relation: str = "both", base: DataFrame | None = None, folds: int = 10) -> list[DataFrame]:
    """Out-of-fold predictions of the base and of each pass; a pass adds the mean prediction of the related hosts as a feature and trains anew on the same folds."""
    from hostgraph.operators.smooth import neighbor_mean

    rows, names = df, list(features)
    pred = cut(base if base is not None else oof_predictions(rows, lambda d: fit(d, names), folds))
    out = [pred]
    for k in range(1, passes + 1):
        f = neighbor_mean(edges, pred, relation).withColumnRenamed("f", f"near_{k}")
        rows = cut(rows.join(f, "host_id", "left"))
        names = [*names, f"near_{k}"]
        pred = cut(oof_predictions(rows, lambda d, names=tuple(names): fit(d, list(names)), folds))
        out.append(pred)
    return out
