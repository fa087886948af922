"""The experiments: cost sweeps, bags, feature groups, clusters, walks and stacking, one row a published column."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.operators import content, learn, linkfeat, measure, partition, smooth
from hostgraph.plans import core
from hostgraph.sources import profiles as P
from hostgraph.sources.tables import cut, load

#: Sizes of the experiments: tenfold, ten bags; trees of this depth.
FOLDS, BAGS, DEPTH = 10, 10, 4
COSTS = (1, 10, 20, 30, 50)
CONTENT = ["words", "avg_len", "cp_500", "cr_500", "qp_500", "qr_500", "tri_likelihood", "tri_entropy", "upper_share", "mark_share"]
LINK = ["in_degree", "out_degree", "in_nbr_in", "in_nbr_out", "out_nbr_in", "out_nbr_out", "returned", "weight_in", "weight_out"]


def doc_features(spark, d) -> DataFrame:
    """Documents as hosts: content features of the text, link features of shared lines, labels and folds."""
    docs, tokens = load(spark, d, "documents"), P.doc_tokens(spark, d)
    n = F.size("tokens")
    size = tokens.select("page_id", n.cast("double").alias("words"), F.when(n > 0, F.aggregate("tokens", F.lit(0), lambda a, x: a + F.length(x)) / n).alias("avg_len"))
    terms = content.term_precision_recall(tokens, core.popular_terms(spark, d), "c", (500,)).join(content.term_precision_recall(tokens, core.query_terms(spark, d), "q", (500,)), "page_id")
    chars = F.greatest(F.length("text"), F.lit(1))
    shape = docs.select(F.col("doc_id").alias("page_id"), (F.length(F.regexp_replace("text", r"[^\p{Lu}]", "")) / chars).alias("upper_share"), (F.length(F.regexp_replace("text", r"[\p{L}\p{N}\s]", "")) / chars).alias("mark_share"))
    edges = P.doc_links(spark, d)
    link = linkfeat.degrees(edges).join(linkfeat.neighbor_degrees(edges), "node", "left").join(linkfeat.reciprocity(edges), "node", "left")
    weights = edges.groupBy(F.col("dst").alias("node")).agg(F.sum("weight").alias("weight_in")).join(edges.groupBy(F.col("src").alias("node")).agg(F.sum("weight").alias("weight_out")), "node", "full")
    held = size.join(terms, "page_id").join(content.trigram_stats(tokens), "page_id").join(shape, "page_id").withColumnRenamed("page_id", "host_id")
    held = held.join(link.join(weights, "node", "left").withColumnRenamed("node", "host_id"), "host_id", "left").join(P.doc_labels(spark, d), "host_id", "left")
    return cut(P.folds(held.na.fill(0.0, [*CONTENT, *LINK]), FOLDS))


def host_rows(spark, d) -> DataFrame:
    """Hosts of the planted graph with degrees, the base prediction as a feature, labels and folds."""
    edges = P.planted_edges(spark, d)
    held = P.planted_labels(spark, d).join(P.planted_predictions(spark, d), "host_id").join(linkfeat.degrees(edges).withColumnRenamed("node", "host_id"), "host_id", "left")
    return cut(P.folds(held.na.fill(0), FOLDS))


def tree_fit(r: float, depth: int = DEPTH, mode: str = "weight") -> Callable:
    def fit(rows: DataFrame, names: list[str]):
        model = learn.fit_tree(rows, names, r, depth, mode)
        return lambda test: learn.tree_score(model, test, names)

    return fit


def bag_fit(r: float, bags: int = BAGS, depth: int = DEPTH) -> Callable:
    def fit(rows: DataFrame, names: list[str]):
        model = learn.fit_bag(rows, names, r, bags, depth)
        return lambda test: learn.bag_vote(model, test, names)

    return fit


def scored(rows: DataFrame, names: list[str], fit: Callable, folds: int = FOLDS) -> DataFrame:
    return learn.oof_predictions(rows, lambda part: fit(part, names), folds)


def line(pred: DataFrame, known: DataFrame, config: str) -> DataFrame:
    """One row of a table: averaged matrix and rates."""
    return measure.cv_confusion(pred, known).select(F.lit(config).alias("config"), *"abcd", "tpr", "fpr", "f")


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def table_cost_tree(spark, d, costs=COSTS):
    rows, known = doc_features(spark, d), P.doc_labels(spark, d)
    return union([line(scored(rows, CONTENT + LINK, tree_fit(r)), known, f"R={r}") for r in costs])


def table_bagging(spark, d, costs=COSTS):
    rows, known = doc_features(spark, d), P.doc_labels(spark, d)
    return union([line(scored(rows, CONTENT + LINK, bag_fit(r)), known, f"R={r}") for r in costs])


def table_feature_groups(spark, d):
    rows, known = doc_features(spark, d), P.doc_labels(spark, d)
    groups = {"both": CONTENT + LINK, "link": LINK, "content": CONTENT}
    return union([line(scored(rows, names, bag_fit(30)), known, group) for group, names in groups.items()])


def baseline_plain_tree(spark, d):
    return line(scored(doc_features(spark, d), CONTENT + LINK, tree_fit(1)), P.doc_labels(spark, d), "R=1")


def baseline_cost_tree(spark, d):
    return line(scored(doc_features(spark, d), CONTENT + LINK, tree_fit(20)), P.doc_labels(spark, d), "R=20")


def baseline_bag(spark, d):
    return line(scored(doc_features(spark, d), CONTENT + LINK, bag_fit(30)), P.doc_labels(spark, d), "R=30")


def baseline_other_learners(spark, d):
    rows, known = doc_features(spark, d), P.doc_labels(spark, d)

    def fit(kind):
        def inner(part, names):
            model = learn.fit_other(part, names, kind)
            return lambda test: learn.tree_score(model, test, names)

        return inner

    return union([line(scored(rows, CONTENT + LINK, fit(kind)), known, kind) for kind in ("logistic", "bayes", "boosted")])


def oof_predictions(spark, d):
    return scored(doc_features(spark, d), CONTENT, tree_fit(20)).withColumn("p", F.round("p", 6))


def tree_usage(spark, d):
    """Features that a tree, a bag and a bag after one stacking pass use."""
    rows = doc_features(spark, d).where("is_spam IS NOT NULL")
    names = CONTENT + LINK
    near = smooth.neighbor_mean(P.doc_links(spark, d), cut(scored(rows, names, bag_fit(30))), "both").withColumnRenamed("f", "near_1")
    fits = (("tree", learn.fit_tree(rows, names, 20), names), ("bag", learn.fit_bag(rows, names, 30, BAGS), names), ("stacked", learn.fit_bag(rows.join(near, "host_id"), [*names, "near_1"], 30, BAGS), [*names, "near_1"]))
    out = [(kind, *learn.tree_usage(model, own, set(CONTENT)).values()) for kind, model, own in fits]
    return spark.createDataFrame(out, "model string, features int, content int, nodes int")


def learned_bases(spark, d, rows: DataFrame) -> dict[str, DataFrame]:
    """Out-of-fold predictions of documents by one tree and by a bag."""
    return {"without bagging": cut(scored(rows, CONTENT + LINK, tree_fit(20))), "with bagging": cut(scored(rows, CONTENT + LINK, bag_fit(30)))}


def table_clustering_learned(spark, d, share: float = 1.0):
    """Cluster votes on learned predictions of documents over the graph of shared lines, without and with bagging."""
    rows, known, edges = doc_features(spark, d), P.doc_labels(spark, d), cut(P.doc_links(spark, d))
    nodes = rows.select(F.col("host_id").alias("node"))
    held = cut(partition.partition_multilevel(edges, nodes, max(2, round(share * rows.count() / 11.4)), rounds=5, refine=1))
    parts = []
    for arm, base in learned_bases(spark, d, rows).items():
        parts += [line(base, known, f"{arm}: base"), line(partition.cluster_vote(base, held, 0.1, 0.6), known, f"{arm}: cluster votes")]
    return union(parts)


def table_propagation_learned(spark, d, alpha: float = 0.3, rounds: int = 10):
    """Walks from learned predictions of documents in three directions, without and with bagging."""
    rows, known, edges = doc_features(spark, d), P.doc_labels(spark, d), cut(P.doc_links(spark, d))
    nodes, parts = rows.select(F.col("host_id").alias("node")), []
    for arm, base in learned_bases(spark, d, rows).items():
        parts.append(line(base, known, f"{arm}: base"))
        for direction in ("forward", "backward", "both"):
            value = cut(smooth.propagate(edges, base, nodes, alpha, rounds, direction))
            scores = P.folds(core.scaled(value, nodes, "value").select(F.col("node").alias("host_id"), F.round("value", 3).alias("p")))
            parts.append(line(smooth.apply_threshold(scores, smooth.learn_threshold(scores, known)), known, f"{arm}: {direction}"))
    return union(parts)


def table_stacking_learned(spark, d, passes: int = 2):
    """Stacking passes that start from a learned bag of documents, over both kinds of neighbours."""
    rows, known = doc_features(spark, d), P.doc_labels(spark, d)
    base = learned_bases(spark, d, rows)["with bagging"]
    out = learn.stack(rows, CONTENT + LINK, cut(P.doc_links(spark, d)), known, bag_fit(30), passes, "both", base, FOLDS)
    return union([line(pred, known, f"pass {k}") for k, pred in enumerate(out)])


def table_exact_bagging(spark, d, costs=(30,)):
    """Bags whose sets have exactly the original size."""
    rows, known = doc_features(spark, d), P.doc_labels(spark, d)

    def fit(r):
        def inner(part, names):
            model = learn.fit_exact_bag(part, names, r, BAGS, DEPTH)
            return lambda test: learn.bag_vote(model, test, names)

        return inner

    return union([line(scored(rows, CONTENT + LINK, fit(r)), known, f"R={r}") for r in costs])


def information_gain(spark, d):
    rows = host_rows(spark, d)
    near = smooth.neighbor_mean(P.planted_edges(spark, d), P.planted_predictions(spark, d), "both")
    return learn.information_gain(rows.join(near, "host_id"), ["in_degree", "out_degree", "f"], 16)


def clusters(spark, d, share: float = 1.0) -> DataFrame:
    n = core.hosts(spark, d).count()
    return cut(partition.partition_multilevel(P.planted_edges(spark, d), core.hosts(spark, d), max(2, round(share * n / 11.4)), rounds=5, refine=1))


def table_clustering(spark, d, shares=(0.5, 1.0, 2.0)):
    """Cluster votes on the planted base prediction, by number of clusters and thresholds; the base first."""
    pred, known = cut(P.folds(P.planted_predictions(spark, d))), cut(P.planted_labels(spark, d))
    parts = [line(pred, known, "base")]
    for share in shares:
        held = clusters(spark, d, share)
        parts += [line(partition.cluster_vote(pred, held, low, high), known, f"{share:g} x hosts / 11.4, {low}, {high}") for low, high in ((0.10, 0.60), (0.25, 0.75), (0.5, 0.5))]
    return union(parts)


def table_cluster_variants(spark, d):
    pred, known, held = cut(P.folds(P.planted_predictions(spark, d))), cut(P.planted_labels(spark, d)), clusters(spark, d)
    edges = P.planted_edges(spark, d)
    votes = {"all": {}, "at least 8 hosts": {"min_size": 8}, "relative cut at most 20": {"max_cut": 20.0, "edges": edges}}
    return union([line(partition.cluster_vote(pred, held, 0.1, 0.6, **o), known, name) for name, o in votes.items()])


def table_propagation(spark, d, alpha: float = 0.3, rounds: int = 10):
    """Walks in three directions, thresholds learned on the other folds; the base first."""
    base, known, nodes = cut(P.planted_predictions(spark, d)), cut(P.planted_labels(spark, d)), core.hosts(spark, d)
    edges = cut(P.planted_edges(spark, d))
    parts = [line(P.folds(base), known, "base")]
    for direction in ("forward", "backward", "both"):
        value = cut(smooth.propagate(edges, base, nodes, alpha, rounds, direction))
        # ranks of 500 levels keep the sweep small; a mean of 1 makes levels alike at any size
        scores = P.folds(core.scaled(value, nodes, "value").select(F.col("node").alias("host_id"), F.round("value", 3).alias("p")))
        parts.append(line(smooth.apply_threshold(scores, smooth.learn_threshold(scores, known)), known, direction))
    return union(parts)


def stacked(spark, d, passes: int, relation: str) -> list[DataFrame]:
    rows = host_rows(spark, d)
    edges = cut(P.planted_edges(spark, d))
    base = P.folds(P.planted_predictions(spark, d), FOLDS)
    return learn.stack(rows, ["p", "in_degree", "out_degree"], edges, P.planted_labels(spark, d), tree_fit(1), passes, relation, base, FOLDS)


def table_stacking(spark, d):
    """Base and one pass with each set of neighbours."""
    known, parts = P.planted_labels(spark, d), []
    for relation in ("in", "out", "both"):
        base, one = stacked(spark, d, 1, relation)
        parts += [line(base, known, "base")] * (not parts) + [line(one, known, relation)]
    return union(parts)


def table_stacking_passes(spark, d):
    known = P.planted_labels(spark, d)
    return union([line(pred, known, f"pass {k}") for k, pred in enumerate(stacked(spark, d, 2, "both"))])


def stacked_significance(spark, d):
    """McNemar's test of one stacking pass against the base."""
    base, one = stacked(spark, d, 1, "both")
    return measure.mcnemar(base, one, P.planted_labels(spark, d))


def combined_smoothing(spark, d):
    """Stacking, then a cluster vote, then a walk."""
    known, nodes = P.planted_labels(spark, d), core.hosts(spark, d)
    _, one = stacked(spark, d, 1, "both")
    voted = cut(partition.cluster_vote(one, clusters(spark, d), 0.1, 0.6))
    value = smooth.propagate(P.planted_edges(spark, d), voted, nodes, 0.3, 3, "both")
    scores = P.folds(core.scaled(value, nodes, "value").select(F.col("node").alias("host_id"), F.round("value", 3).alias("p")))
    last = smooth.apply_threshold(scores, smooth.learn_threshold(scores, known))
    return union([line(one, known, "stacked"), line(voted, known, "stacked, voted"), line(last, known, "stacked, voted, walked")])


def negative_control(spark, d):
    """Neighbour means on a graph without homophily: nearest embeddings, classes by parity of the label; no gain is expected."""
    edges = cut(P.emb_knn(spark, d))
    known = load(spark, d, "embeddings").select(F.col("vec_id").alias("host_id"), (F.col("label") < 2).alias("is_spam"))
    pred = P.folds(known.select("host_id", F.when(F.col("is_spam"), ((F.col("host_id") * 97) % 1000 < 787)).otherwise((F.col("host_id") * 97) % 1000 < 57).cast("double").alias("p")))
    near = smooth.neighbor_mean(edges, pred, "both").join(pred.select("host_id", "fold"), "host_id").select("host_id", F.col("f").alias("p"), "fold")
    return union([line(pred, known, "base"), line(near, known, "neighbour mean")])


def tree_expr(spark, d):
    """A tree's scores as generated SQL and by the model itself, side by side."""
    rows = host_rows(spark, d)
    names = ["p", "in_degree", "out_degree"]
    model = learn.fit_tree(rows, names, 1, 3)
    by_sql = learn.bag_vote(model, rows, names).withColumnRenamed("p", "by_sql")
    by_model = learn.tree_score(model, rows, names).select("host_id", (F.col("p") > 0.5).cast("double").alias("by_model"))
    return by_sql.join(by_model, "host_id").agg(F.count("*").alias("hosts"), F.count_if(F.col("by_sql") == F.col("by_model")).alias("equal"))


QUERIES = {f.__name__: f for f in (
    table_cost_tree, table_bagging, table_feature_groups, baseline_plain_tree, baseline_cost_tree, baseline_bag, baseline_other_learners, oof_predictions, tree_usage, information_gain, table_clustering, table_cluster_variants,
    table_propagation, table_stacking, table_stacking_passes, stacked_significance, combined_smoothing, negative_control, tree_expr, table_clustering_learned, table_propagation_learned, table_stacking_learned, table_exact_bagging,
)}
