"""Queries over graphs, labels, walks, smoothing and content: one for each method."""

from __future__ import annotations

from functools import partial, reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.functions.columns import round_scaled
from hostgraph.operators import content, graph, labels, linkfeat, measure, partition, rank, sample, smooth, supporters, topology
from hostgraph.sources import profiles as P
from hostgraph.sources.tables import cut, load

TRUSTED_SUFFIXES = [".org", ".net"]
#: Fixed values of the experiments: rounds, damping, restart and thresholds.
ROUNDS, WALK_ROUNDS, ALPHA = 5, 10, 0.3
LEVELS = (100, 200, 500, 1000)


def rounded(df: DataFrame, *names: str, digits: int = 6) -> DataFrame:
    return df.withColumns({n: F.round(n, digits) for n in names})


def hosts(spark, d) -> DataFrame:
    return P.planted_labels(spark, d).select(F.col("host_id").alias("node"))


# labels and sampling


def label_agreement(spark, d):
    return labels.reconcile_labels(P.doc_votes(spark, d))


def web_hosts(spark, d):
    return P.web_pages(spark, d).select("host").distinct()


def label_whitelist(spark, d):
    return labels.whitelist_labels(web_hosts(spark, d), TRUSTED_SUFFIXES)


def label_census(spark, d):
    held = load(spark, d, "documents").select(F.col("doc_id").alias("host_id"))
    return labels.label_census(held, P.doc_labels(spark, d))


def trust_seeds(spark, d):
    spam = P.planted_labels(spark, d).where("is_spam").select(F.col("host_id").alias("node"))
    directory = hosts(spark, d).where("node % 3 = 0")
    return labels.pick_seeds(hosts(spark, d), directory, spam, 200)


def web_anchor_input(spark, d):
    pages = load(spark, d, "pages")
    return pages.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host_id"), "url")


def host_links_within(spark, d):
    """Links from each page of a host to the next two by id: a stand-in for links within hosts, which the given anchors lack."""
    from pyspark.sql import Window

    w = Window.partitionBy("host_id").orderBy("page_id")
    pages = P.web_pages(spark, d).select("page_id", F.col("host").alias("host_id"))
    led = pages.select(F.col("page_id").alias("src"), F.lead("page_id", 1).over(w).alias("a"), F.lead("page_id", 2).over(w).alias("b"))
    return led.select("src", F.explode(F.array("a", "b")).alias("dst")).where("dst IS NOT NULL")


def bfs_summary(spark, d):
    pages = P.web_pages(spark, d).select("page_id", F.col("host").alias("host_id"))
    home = pages.groupBy("host_id").agg(F.min("page_id").alias("page_id"))
    return sample.bfs_summary(pages, host_links_within(spark, d), home, max_pages=5, max_depth=3)


def bfs_summary_full(spark, d, max_pages=400):
    """The published summary: 400 pages a host at any depth, as a page among the first n is at most n - 1 links from home."""
    pages = P.web_pages(spark, d).select("page_id", F.col("host").alias("host_id"))
    home = pages.groupBy("host_id").agg(F.min("page_id").alias("page_id"))
    return sample.bfs_summary(pages, host_links_within(spark, d), home, max_pages=max_pages, max_depth=max_pages)


def page_rank(spark, d, rounds=ROUNDS):
    pages = load(spark, d, "pages").select(F.col("page_id").alias("node"))
    return rank.pagerank(P.web_links_owned(spark, d), pages, rounds=rounds)


def anchor_pages(spark, d):
    links = P.web_links_owned(spark, d)
    degree = links.groupBy(F.col("dst").alias("node")).agg(F.count_distinct("src").cast("double").alias("value"))
    return sample.anchor_pages(web_anchor_input(spark, d), degree)


def usable_hosts(spark, d):
    return sample.usable_hosts(anchor_pages(spark, d), bfs_summary(spark, d))


# graphs


def page_links_owned(spark, d):
    return P.web_links_owned(spark, d).groupBy("src", "dst").agg(F.count("*").alias("links"))


def page_links_raw(spark, d):
    return graph.page_links(load(spark, d, "pages"), "raw")


def host_edges_undirected(spark, d):
    return graph.undirected(P.order_host_edges(spark, d))


def host_edges_transposed(spark, d):
    return graph.transpose(P.order_host_edges(spark, d))


def host_edges_pruned(spark, d):
    return graph.prune(P.planted_edges(spark, d), 2)


def domain_edges(spark, d):
    return graph.host_edges(P.web_links_owned(spark, d), P.web_pages(spark, d).select("page_id", F.col("host").alias("host_id")), level="domain")


def web_host_edges(spark, d):
    return P.web_host_edges(spark, d)


def host_components(spark, d):
    return graph.components(host_edges_pruned(spark, d))


def component_mix(spark, d):
    return graph.component_mix(host_components(spark, d), P.planted_labels(spark, d))


# link features


def degrees(spark, d):
    return linkfeat.degrees(P.planted_edges(spark, d))


def neighbor_degrees(spark, d):
    return rounded(linkfeat.neighbor_degrees(P.planted_edges(spark, d)), "in_nbr_in", "in_nbr_out", "out_nbr_in", "out_nbr_out")


def reciprocity(spark, d):
    return rounded(linkfeat.reciprocity(P.planted_edges(spark, d)), "returned_share")


def assortativity(spark, d):
    edges = P.planted_edges(spark, d)
    held = linkfeat.assortativity(edges, "in").join(linkfeat.assortativity(edges, "out"), "node").join(linkfeat.assortativity(edges, "total"), "node")
    return rounded(held, "assortativity_in", "assortativity_out", "assortativity_total")


def scaled(df: DataFrame, nodes: DataFrame, *names: str) -> DataFrame:
    """Values times the number of nodes (mean 1), rounded."""
    n = nodes.agg(F.count("*").cast("double").alias("n_nodes"))
    return df.join(F.broadcast(n)).withColumns({c: F.round(F.col(c) * F.col("n_nodes"), 6) for c in names}).drop("n_nodes")


def pagerank_pages(spark, d):
    return scaled(page_rank(spark, d), load(spark, d, "pages"), "value")


def pagerank_hosts(spark, d, rounds=ROUNDS):
    return scaled(rank.pagerank(P.planted_edges(spark, d), hosts(spark, d), rounds=rounds), hosts(spark, d), "value")


def pagerank_features(spark, d):
    edges = P.planted_edges(spark, d)
    held = linkfeat.degrees(edges).select("node", (F.col("in_degree") + 1.0).alias("value"))
    out = rank.pagerank_features(edges, held)
    return rounded(out, *(c for c in out.columns if c != "node"))


def trust(spark, d, rounds=ROUNDS):
    return rank.trustrank(P.planted_edges(spark, d), hosts(spark, d), trust_seeds(spark, d), rounds=rounds)


def trustrank(spark, d):
    return scaled(trust(spark, d), hosts(spark, d), "value")


def spam_mass(spark, d):
    pr = rank.pagerank(P.planted_edges(spark, d), hosts(spark, d), rounds=ROUNDS)
    return rounded(rank.spam_mass(pr, trust(spark, d)).select("node", "spam_mass", "non_spam_mass"), "spam_mass", "non_spam_mass", digits=5)


def mass_classifier(spark, d):
    """Rates at each cut of the trust share alone, on 20 levels."""
    mass = rank.spam_mass(rank.pagerank(P.planted_edges(spark, d), hosts(spark, d), rounds=ROUNDS), trust(spark, d))
    scores = mass.select(F.col("node").alias("host_id"), F.floor(F.round(F.greatest(F.col("spam_mass"), F.lit(-1.0)), 5) * 20).cast("double").alias("p"))
    held = measure.threshold_sweep(scores, P.planted_labels(spark, d))
    return rounded(held, "tpr", "fpr", "precision", "f")


def truncated_pagerank(spark, d):
    return scaled(rank.truncated_pagerank(P.planted_edges(spark, d), hosts(spark, d), rounds=ROUNDS), hosts(spark, d), "t1", "t2", "t3", "t4")


def supporters_exact(spark, d, mode="within"):
    return supporters.supporters_exact(P.planted_edges(spark, d), 3, mode)


def supporters_bitmask(spark, d):
    return rounded(supporters.supporters_bitmask(P.planted_edges(spark, d), hosts(spark, d), 3, copies=32), "n1", "n2", "n3")


def supporters_hll(spark, d):
    return supporters.supporters_hll(P.planted_edges(spark, d), hosts(spark, d), 3)


def bottleneck(spark, d):
    return rounded(supporters.bottleneck(supporters_exact(spark, d), 3), "bottleneck")


def bottleneck_hist(spark, d):
    held = bottleneck(spark, d).join(P.planted_labels(spark, d).withColumnRenamed("host_id", "node"), "node")
    return measure.class_histogram(held, "bottleneck", 1, 11, 20)


def bottleneck_by_distance(spark, d):
    """Histograms of the bottleneck number over distances up to 2, 3 and 4, by class, with neighbourhoods within a distance and at it."""
    known, parts = P.planted_labels(spark, d).withColumnRenamed("host_id", "node"), []
    rings = cut(supporters.supporters_exact(P.planted_edges(spark, d), 4, "exact").join(known, "node"))
    for mode, held in (("within", supporters.within(rings, 4)), ("exact", rings)):
        for k in (2, 3, 4):
            necks = rounded(supporters.bottleneck(held, k), "bottleneck").join(held.select("node", "is_spam"), "node")
            parts.append(measure.class_histogram(necks, "bottleneck", 0, 11, 22).select(F.lit(mode).alias("mode"), F.lit(k).alias("d"), "is_spam", "bin", "n", "share"))
    return reduce(DataFrame.unionByName, parts)


def host_link_vector(spark, d, rounds=10):
    edges, nodes = P.planted_edges(spark, d), hosts(spark, d)
    held = rank.pagerank(edges, nodes, rounds=rounds)
    return linkfeat.link_vector(edges, held, trust(spark, d, rounds), rank.truncated_pagerank(edges, nodes, rounds=rounds), supporters.supporters_bitmask(edges, nodes, 4, 16))


def link_vector_hosts(spark, d):
    """140 columns a host of the web pages: 63 for the home page, 63 for the top page, 14 for the host."""
    links, pages = P.web_links_owned(spark, d), load(spark, d, "pages").select(F.col("page_id").alias("node"))
    host_of = P.web_pages(spark, d).select("page_id", F.col("host").alias("host_id"))
    pr = rank.pagerank(links, pages, rounds=10)
    seeds = pages.where("node % 5 = 0")
    tr = rank.trustrank(links, pages, seeds, rounds=10)
    same = links.join(host_of.select(F.col("page_id").alias("src"), F.col("host_id").alias("a")), "src").join(host_of.select(F.col("page_id").alias("dst"), F.col("host_id").alias("b")), "dst")
    same = same.groupBy(F.col("src").alias("node")).agg(F.avg((F.col("a") == F.col("b")).cast("double")).alias("same_share"))
    vector = linkfeat.link_vector(links, pr, tr, rank.truncated_pagerank(links, pages, rounds=10), supporters.supporters_bitmask(links, pages, 4, 16), same)
    anchors = sample.anchor_pages(web_anchor_input(spark, d), pr)
    prefixed = lambda key, tag: vector.select(F.col("node").alias(key), *(F.col(c).alias(f"{tag}_{c}") for c in vector.columns if c != "node"))
    edges = P.web_host_edges(spark, d)
    deg = linkfeat.degrees(edges).join(linkfeat.reciprocity(edges), "node", "left").join(linkfeat.assortativity(edges), "node", "left")
    weight = edges.groupBy(F.col("dst").alias("node")).agg(F.sum("weight").alias("weighted_in")).join(edges.groupBy(F.col("src").alias("node")).agg(F.sum("weight").alias("weighted_out")), "node", "full")
    host_nodes = host_of.select(F.col("host_id").alias("node")).distinct()
    ids = host_nodes.select("node", F.pmod(F.xxhash64("node"), F.lit(1 << 28)).alias("id"))
    numbered = edges.join(ids.select(F.col("node").alias("src"), F.col("id").alias("s")), "src").join(ids.select(F.col("node").alias("dst"), F.col("id").alias("t")), "dst").select(F.col("s").alias("src"), F.col("t").alias("dst"))
    number_nodes = ids.select(F.col("id").alias("node"))
    sup = supporters.supporters_bitmask(numbered, number_nodes, 4, 16)
    neck = supporters.bottleneck(sup, 4)
    hpr = rank.pagerank(edges, host_nodes, rounds=10)
    htr = rank.trustrank(edges, host_nodes, host_nodes.where("node LIKE '%.org'"), rounds=10)
    own = host_nodes.join(deg, "node", "left").join(weight, "node", "left").join(hpr.withColumnRenamed("value", "host_pagerank"), "node").join(htr.withColumnRenamed("value", "host_trust"), "node").join(ids, "node")
    own = own.join(sup.join(neck, "node").withColumnRenamed("node", "id"), "id").join(anchors.select(F.col("host_id").alias("node"), "n_pages", "home_page", "top_page"), "node")
    picked = own.select(
        F.col("node").alias("host_id"), "home_page", "top_page", *(F.coalesce(F.col(c), F.lit(0)).cast("double").alias(f"host_{c}") for c in ("in_degree", "out_degree", "weighted_in", "weighted_out", "returned", "assortativity_total", "n2", "n3", "n4", "bottleneck", "n_pages")),
        "host_pagerank", "host_trust", (F.col("host_trust") / F.col("host_pagerank")).alias("host_trust_by_pagerank"),
    )
    return picked.join(prefixed("home_page", "home"), "home_page").join(prefixed("top_page", "top"), "top_page").drop("home_page", "top_page")


# content


def parse_pages(spark, d):
    return content.parse_pages(load(spark, d, "pages"))


def parse_pages_strict(spark, d):
    return content.parse_pages_strict(load(spark, d, "pages"))


def content_words(spark, d):
    return rounded(content.word_counts(parse_pages(spark, d)), "avg_len")


def content_fractions(spark, d):
    return rounded(content.fractions(parse_pages(spark, d)), "anchor_frac", "visible_frac")


def content_compression(spark, d):
    return content.compression_rate(parse_pages(spark, d))


def doc_terms(spark, d):
    return P.doc_tokens(spark, d).select(F.explode("tokens").alias("term"))


def popular_terms(spark, d):
    return content.popular_terms(doc_terms(spark, d))


def query_terms(spark, d):
    return content.popular_terms(P.query_log(spark, d))


def corpus_precision_recall(spark, d):
    return content.term_precision_recall(P.doc_tokens(spark, d), popular_terms(spark, d), "c")


def query_precision_recall(spark, d):
    return content.term_precision_recall(P.doc_tokens(spark, d), query_terms(spark, d), "q")


def query_precision_hist(spark, d):
    held = query_precision_recall(spark, d).select(F.col("page_id").alias("host_id"), "qp_500").join(P.doc_labels(spark, d), "host_id")
    return measure.class_histogram(held, "qp_500", 0, 1.0, 20)


def trigram_stats(spark, d):
    return rounded(content.trigram_stats(P.doc_tokens(spark, d)), "tri_likelihood", "tri_entropy")


def content_vector(spark, d):
    return content.content_vector(parse_pages(spark, d), popular_terms(spark, d), query_terms(spark, d))


def host_content(spark, d):
    """The 96 aggregates over three exact features of pages; ``host_features`` has them over all 24."""
    parsed = parse_pages(spark, d)
    counts = content.word_counts(parsed).join(content.fractions(parsed), "page_id").select("page_id", "words", "title_words", F.coalesce("anchor_frac", F.lit(0.0)).alias("anchor_frac"))
    held = content.host_content(counts, web_anchor_input(spark, d), anchor_pages(spark, d))
    return rounded(held, *(c for c in held.columns if c.startswith(("mean", "var"))), digits=5)


def host_features(spark, d):
    """All 236 columns: 140 of links, 96 of content."""
    own = content.host_content(content_vector(spark, d), web_anchor_input(spark, d), anchor_pages(spark, d))
    return content.host_features(link_vector_hosts(spark, d), own)


# topology, clusters, walks and neighbour means


def fraction(side, spark, d):
    return rounded(topology.spam_fraction(P.planted_edges(spark, d), P.planted_labels(spark, d), side), "fraction")


def spam_fraction_hist(spark, d):
    parts = [fraction(s, spark, d).withColumn("side", F.lit(s)) for s in ("in", "out")]
    held = parts[0].unionByName(parts[1]).join(P.planted_labels(spark, d), "host_id")
    return measure.class_histogram(held, "fraction", 0, 1.0001, 10, ("side", "is_spam"))


def partition_components(spark, d):
    return partition.partition_components(P.planted_edges(spark, d), hosts(spark, d), 2)


def even_clusters(spark, d):
    """Clusters by a rule on ids, so that votes can be checked apart from partitions: neighbours of a hundred ids, spam and normal apart by parity of their planted class."""
    return P.planted_labels(spark, d).select("host_id", (F.floor(F.col("host_id") / 20) * 2 + F.when(F.col("is_spam") & (F.col("host_id") % 5 < 3), 1).otherwise(0)).cast("long").alias("cluster_id"))


def cluster_spamicity(spark, d):
    return rounded(partition.cluster_spamicity(P.planted_predictions(spark, d), even_clusters(spark, d)), "spamicity")


def vote(spark, d, **options):
    return partition.cluster_vote(P.planted_predictions(spark, d), even_clusters(spark, d), **options)


def cluster_vote_max_cut(spark, d):
    return vote(spark, d, max_cut=30.0, edges=P.planted_edges(spark, d))


def cluster_cut(spark, d):
    held = partition.relative_cut(P.planted_edges(spark, d), even_clusters(spark, d))
    return held.where("inside > 0").select("cluster_id", "leaving", "inside", F.round("relative_cut", 6).alias("relative_cut"))


def partition_multilevel(spark, d):
    n = hosts(spark, d).count()
    return partition.partition_multilevel(P.planted_edges(spark, d), hosts(spark, d), max(2, round(n / 11.4)), rounds=5, refine=1)


def partition_quality(spark, d):
    return rounded(measure.partition_quality(P.planted_edges(spark, d), even_clusters(spark, d)), "balance")


def spread(direction, spark, d, rounds=WALK_ROUNDS):
    held = smooth.propagate(P.planted_edges(spark, d), P.planted_predictions(spark, d), hosts(spark, d), ALPHA, rounds, direction)
    return scaled(held, hosts(spark, d), "value")


def alpha_sweep(spark, d):
    held = smooth.alpha_sweep(P.planted_edges(spark, d), P.planted_predictions(spark, d), hosts(spark, d), rounds=3)
    return scaled(held, hosts(spark, d), "value")


def alpha_sweep_full(spark, d):
    """The published sweep: as many rounds as the walk itself."""
    held = smooth.alpha_sweep(P.planted_edges(spark, d), P.planted_predictions(spark, d), hosts(spark, d), rounds=WALK_ROUNDS)
    return scaled(held, hosts(spark, d), "value")


def folded_predictions(spark, d):
    """Scores with several levels: the share of the planted prediction around each host."""
    near = smooth.neighbor_mean(P.planted_edges(spark, d), P.planted_predictions(spark, d), "both")
    return P.folds(near.select("host_id", round_scaled(F.col("f"), 2).alias("p")))


def learn_threshold(spark, d):
    return smooth.learn_threshold(folded_predictions(spark, d), P.planted_labels(spark, d))


def mean_near(relation, spark, d):
    return rounded(smooth.neighbor_mean(P.planted_edges(spark, d), P.planted_predictions(spark, d), relation), "f")


def convergence_trace(spark, d):
    """Change of the walk in each of ten rounds, to nine digits."""
    history: list[float] = []
    smooth.propagate(P.planted_edges(spark, d), P.planted_predictions(spark, d), hosts(spark, d), ALPHA, WALK_ROUNDS, "both", history=history)
    return spark.createDataFrame([(k + 1, round(float(v), 9)) for k, v in enumerate(history)], "round int, delta double")


# measures


def confusion(spark, d):
    return measure.confusion(P.planted_predictions(spark, d), P.planted_labels(spark, d))


def rates(spark, d):
    return measure.rates(P.planted_predictions(spark, d), P.planted_labels(spark, d))


def cv_confusion(spark, d):
    held = measure.cv_confusion(P.folds(P.planted_predictions(spark, d)), P.planted_labels(spark, d))
    return rounded(held, "a", "b", "c", "d", "tpr", "fpr", "precision", "f")


def threshold_sweep(spark, d):
    held = measure.threshold_sweep(folded_predictions(spark, d), P.planted_labels(spark, d))
    return held.withColumns({n: round_scaled(F.col(n), 6) for n in ("tpr", "fpr", "precision", "f")})


def near_predictions(spark, d, relation="both"):
    return smooth.neighbor_mean(P.planted_edges(spark, d), P.planted_predictions(spark, d), relation).select("host_id", F.round("f", 6).alias("p"))


def mcnemar(spark, d):
    return measure.mcnemar(P.planted_predictions(spark, d), near_predictions(spark, d), P.planted_labels(spark, d))


def paired_fold_test(spark, d):
    """Student's t of ten folds' gains in F from neighbour means."""
    held = measure.paired_fold_test(P.folds(P.planted_predictions(spark, d)), P.folds(near_predictions(spark, d)), P.planted_labels(spark, d))
    return rounded(held, "mean_gain", "t")


def smoothing_passes(spark, d):
    """What each walk costs: passes over its edges, edges read in all, and bytes of state (a node and its value) for each node."""
    edges, nodes = P.planted_edges(spark, d), hosts(spark, d)
    out = None
    for direction in ("forward", "backward", "both"):
        part = measure.walk_report(smooth.directed(edges, direction), nodes, WALK_ROUNDS).select(F.lit(direction).alias("direction"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def gain(spark, d):
    one = measure.rates(P.planted_predictions(spark, d), P.planted_labels(spark, d))
    return measure.gain(one, measure.rates(near_predictions(spark, d), P.planted_labels(spark, d)))


def total_cost(spark, d):
    r = spark.createDataFrame([(float(x),) for x in (1, 10, 20, 30, 50)], "r double")
    return confusion(spark, d).join(F.broadcast(r)).select("r", "a", "b", "c", "d", (F.col("r") * F.col("c") + F.col("b")).alias("cost"))


def min_cost_decision(spark, d):
    """Rates when spam is flagged from 1 / (1 + r) on, for several r (conservative ones below 1 included)."""
    out = None
    for r in (0.5, 1, 10, 20, 30, 50):
        part = measure.rates(near_predictions(spark, d), P.planted_labels(spark, d), round(1 / (1 + r), 6)).withColumn("r", F.lit(float(r)))
        out = part if out is None else out.unionByName(part)
    return out


def baseline_majority(spark, d):
    return measure.rates(P.planted_labels(spark, d).select("host_id", F.lit(0.0).alias("p")), P.planted_labels(spark, d))


def cluster_majority(spark, d):
    return vote(spark, d, t_low=0.5, t_high=0.5)


def table_component_vote(spark, d):
    pred, known = P.planted_predictions(spark, d), P.planted_labels(spark, d)
    return measure.rates(partition.cluster_vote(pred, partition_components(spark, d), 0.25, 0.75), known)


def dataset_census(spark, d):
    out = None
    web, edges = web_hosts(spark, d), P.planted_edges(spark, d)
    for name, df in (("pages", load(spark, d, "pages")), ("page_links", P.web_links_owned(spark, d)), ("web_hosts", web), ("order_links", P.order_links(spark, d)), ("host_edges", P.order_host_edges(spark, d)), ("planted_edges", edges), ("hosts", hosts(spark, d)), ("doc_links", P.doc_links(spark, d)), ("documents", load(spark, d, "documents"))):
        part = df.agg(F.count("*").alias("n")).select(F.lit(name).alias("what"), "n")
        out = part if out is None else out.unionByName(part)
    return out


QUERIES = {f.__name__: f for f in (
    label_agreement, label_whitelist, label_census, trust_seeds, bfs_summary, bfs_summary_full, anchor_pages, usable_hosts, page_links_owned, page_links_raw, host_edges_undirected, host_edges_transposed, host_edges_pruned, domain_edges,
    web_host_edges, host_components, component_mix, degrees, neighbor_degrees, reciprocity, assortativity, pagerank_pages, pagerank_hosts, pagerank_features, trustrank, spam_mass, mass_classifier, truncated_pagerank,
    supporters_exact, supporters_bitmask, supporters_hll, bottleneck, bottleneck_hist, bottleneck_by_distance, link_vector_hosts, parse_pages, parse_pages_strict, content_words, content_fractions, content_compression, popular_terms, query_terms,
    corpus_precision_recall, query_precision_recall, query_precision_hist, trigram_stats, content_vector, host_content, host_features, spam_fraction_hist, partition_components, cluster_spamicity, cluster_vote_max_cut,
    cluster_cut, partition_multilevel, partition_quality, alpha_sweep, alpha_sweep_full, learn_threshold, convergence_trace, confusion, rates, cv_confusion, threshold_sweep, mcnemar, paired_fold_test, smoothing_passes, gain, total_cost, min_cost_decision, baseline_majority,
    cluster_majority, table_component_vote, dataset_census,
)} | {
    "host_edges": P.order_host_edges, "planted_edges": P.planted_edges, "doc_links": P.doc_links, "event_links": P.event_links,
    "supporters_ring": partial(supporters_exact, mode="exact"),
    "spam_fraction_in": partial(fraction, "in"), "spam_fraction_out": partial(fraction, "out"),
    "cluster_vote": vote, "cluster_vote_min_size": partial(vote, min_size=20),
    "propagate_forward": partial(spread, "forward"), "propagate_backward": partial(spread, "backward"), "propagate_both": partial(spread, "both"),
    "neighbor_mean_in": partial(mean_near, "in"), "neighbor_mean_out": partial(mean_near, "out"), "neighbor_mean_both": partial(mean_near, "both"),
}
