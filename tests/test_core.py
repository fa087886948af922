"""Hand answers, brute force and invariants of the host-graph methods."""

import math
import random

import pytest
from pyspark.sql import functions as F

from hostgraph.operators import content, graph, labels, learn, linkfeat, measure, partition, rank, smooth, supporters, topology
from hostgraph.plans import registry
from hostgraph.sources import tables

#: Published (TPR, FPR, F) of the columns, in percent and as F.
PUBLISHED = [(64.0, 5.6, 0.632), (68.0, 6.8, 0.633), (75.6, 8.5, 0.646), (87.0, 15.4, 0.594), (65.8, 2.8, 0.712), (66.7, 3.4, 0.703), (71.1, 4.5, 0.704), (78.7, 5.7, 0.723), (84.1, 8.6, 0.692)]


@pytest.fixture(scope="module")
def toy(spark):
    edges = spark.createDataFrame([(1, 2, 1), (2, 3, 1), (3, 1, 1), (4, 1, 1)], "src long, dst long, weight long")
    pred = spark.createDataFrame([(1, 0.8), (2, 0.2), (3, 0.1), (4, 0.0)], "host_id long, p double")
    return edges, pred, pred.select(F.col("host_id").alias("node"))


@pytest.mark.parametrize(("rounds", "expected"), [(1, (0.7, 0.3, 0, 0)), (2, (0.7, 0.21, 0.09, 0)), (3, (0.727, 0.21, 0.063, 0))])
def test_toy_walk(toy, rounds, expected):
    edges, pred, nodes = toy
    got = {r.node: r.value for r in smooth.propagate(edges, pred, nodes, 0.3, rounds, "forward").collect()}
    assert [got[k] for k in (1, 2, 3, 4)] == pytest.approx(expected)


def random_edges(spark, n=40, m=160, seed=1):
    rnd = random.Random(seed)
    rows = {(rnd.randrange(n), rnd.randrange(n)) for _ in range(m)}
    return sorted((a, b, 1) for a, b in rows if a != b)


@pytest.fixture(scope="module")
def net(spark):
    rows = random_edges(spark)
    edges = tables.cut(spark.createDataFrame(rows, "src long, dst long, weight long"))
    return rows, edges, spark.range(40).withColumnRenamed("id", "node")


def test_walks_keep_their_mass_with_dangling_nodes(net):
    _, edges, nodes = net
    pr = rank.pagerank(edges.where("src % 7 <> 0"), nodes, rounds=4)
    assert pr.agg(F.sum("value")).first()[0] == pytest.approx(1)
    cut = {r.node: r for r in rank.truncated_pagerank(edges, nodes, rounds=6).collect()}
    assert all(r.t1 >= r.t2 >= r.t3 >= r.t4 >= 0 for r in cut.values())


def test_supporters_by_brute_force(net):
    rows, edges, nodes = net
    into = {}
    for a, b, _ in rows:
        into.setdefault(b, set()).add(a)
    got = {r.node: (r.n1, r.n2, r.n3) for r in supporters.supporters_exact(edges, 3).collect()}
    for node, sizes in got.items():
        seen, edge = {node}, {node}
        for d in range(3):
            edge = {x for y in edge for x in into.get(y, ())} - seen
            seen |= edge
            assert sizes[d] == len(seen) - 1
    near = {r.node: r.n3 for r in supporters.supporters_hll(edges, nodes, 3).collect()}
    assert all(abs(near[n] - s[2]) <= 2 for n, s in got.items())
    necks = [r.bottleneck for r in supporters.bottleneck(supporters.supporters_exact(edges, 3), 3).collect()]
    assert min(necks) >= 1


def test_components_and_clusters(net, spark):
    rows, edges, nodes = net
    few = edges.where("src < 12 AND dst < 12 OR src > 30 AND dst > 30")
    got = {r.node: r.component for r in graph.components(few, nodes).collect()}
    root = {n: n for n in range(40)}
    for _ in range(40):
        for a, b, _ in rows:
            if (a < 12 and b < 12) or (a > 30 and b > 30):
                root[a] = root[b] = min(root[a], root[b])
    assert got == root
    held = partition.partition_multilevel(edges, nodes, 8, rounds=3, refine=1)
    sizes = [r["count"] for r in held.groupBy("cluster_id").count().collect()]
    assert sum(sizes) == 40 and max(sizes) <= math.ceil(1.03 * 5) + 1
    quality = measure.partition_quality(edges, held).first()
    assert quality.cut + quality.inside == len(rows)


def test_votes(spark):
    pred = spark.createDataFrame([(1, 0.0), (2, 0.1), (3, 0.9), (4, 0.8), (5, 0.4), (6, 0.6)], "host_id long, p double")
    clusters = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 2), (5, 3), (6, 3)], "host_id long, cluster_id long")
    got = {r.host_id: r.p for r in partition.cluster_vote(pred, clusters, 0.1, 0.6).collect()}
    assert got == {1: 0, 2: 0, 3: 1, 4: 1, 5: 0.4, 6: 0.6}
    again = partition.cluster_vote(spark.createDataFrame(list(got.items()), pred.schema), clusters, 0.1, 0.6)
    assert {r.host_id: r.p for r in again.collect()} == got
    tie = {r.host_id: r.p for r in partition.cluster_vote(pred, clusters, 0.5, 0.5).collect()}
    assert (tie[5], tie[6]) == (0.4, 0.6)


def test_measures(spark):
    known = spark.createDataFrame([(k, k < 4) for k in range(10)], "host_id long, is_spam boolean")
    pred = spark.createDataFrame([(k, float(k in (0, 1, 2, 9))) for k in range(10)], "host_id long, p double")
    r = measure.rates(pred, known).first()
    assert (r.a, r.b, r.c, r.d) == (5, 1, 1, 3) and r.tpr == 0.75 and r.fpr == pytest.approx(1 / 6, abs=1e-6) and r.f == 0.75


def test_published_columns_agree_on_the_share_of_spam():
    for tpr, fpr, f in PUBLISHED:
        r = tpr / 100
        p = f * r / (2 * r - f)
        odds = fpr / 100 * p / (r * (1 - p))  # spam over normal hosts
        assert 0.120 < odds / (1 + odds) < 0.134


def test_reconciled_labels(spark):
    votes = spark.createDataFrame([(1, 1, "spam"), (1, 2, "spam"), (2, 1, "spam"), (2, 2, "normal"), (3, 1, "borderline"), (3, 2, "borderline"), (4, 1, "normal")], "doc_id long, assessor int, verdict string")
    assert [tuple(r) for r in labels.reconcile_labels(votes).collect()] == [(1, True)]
    assert len(labels.reconcile_labels(votes, borderline="normal").collect()) == 2


def test_html_traps(spark):
    html = '<html><head><title>A b</title><script>var t="</p>";</script><style>x</style></head><body><!-- no --><p><b>Seen <a href="/x">Link me</a> end</body></html>'
    r = content.parse_pages(spark.createDataFrame([(1, html), (2, "")], "page_id long, html string")).orderBy("page_id").collect()
    assert (r[0].title, r[0].visible, r[0].anchor_text) == ("A b", "Seen Link me end", "Link me") and r[1].visible == ""
    s = content.parse_pages_strict(spark.createDataFrame([(1, html)], "page_id long, html string")).first()
    assert (s.title, s.visible) == ("A b", "Seen Link me end")


def test_trigrams_of_short_texts(spark):
    rows = [(1, []), (2, ["a", "b"]), (3, ["a", "b", "c"]), (4, ["a", "b", "c", "a", "b", "c"])]
    got = {r.page_id: (r.tri_likelihood, r.tri_entropy) for r in content.trigram_stats(spark.createDataFrame(rows, "page_id long, tokens array<string>")).collect()}
    assert got[1] == got[2] == got[3] == (0, 0)
    assert got[4][1] == pytest.approx(-(2 / 4) * math.log(2 / 4) - 2 * (1 / 4) * math.log(1 / 4))


def test_out_of_fold_predictions_never_see_their_fold(spark):
    rows = spark.createDataFrame([(k, k % 3 == 0, k % 4, float(k % 3)) for k in range(60)], "host_id long, is_spam boolean, fold int, x double")
    seen = []

    def fit(part):
        folds = {r.fold for r in part.select("fold").distinct().collect()}
        seen.append(folds)
        return lambda test: test.select("host_id", F.lit(float(len(folds))).alias("p"))

    out = learn.oof_predictions(rows, fit, 4)
    assert out.count() == 60 and seen == [{0, 1, 2, 3} - {k} for k in range(4)]


def test_trees_as_sql(spark):
    rows = spark.createDataFrame([(k, (k * 7) % 11 > 5, float((k * 7) % 11), float(k % 5)) for k in range(120)], "host_id long, is_spam boolean, x double, y double")
    bag = learn.fit_bag(rows, ["x", "y"], 1, bags=3, depth=3)
    votes = learn.bag_vote(bag, rows, ["x", "y"]).join(rows, "host_id")
    assert votes.where("(p >= 0.5) = is_spam").count() >= 118
    assert learn.tree_usage(bag, ["x", "y"], {"x"})["content"] == 1


def test_topology_shares(spark, toy):
    edges, _, _ = toy
    known = spark.createDataFrame([(1, True), (2, False), (3, None)], "host_id long, is_spam boolean")
    assert {r.host_id: r.fraction for r in topology.spam_fraction(edges, known, "out").collect()} == {1: 0, 3: 1, 4: 1}


def test_degrees_of_empty_and_parallel_edges(spark):
    edges = spark.createDataFrame([(1, 2, 1), (1, 2, 1)], "src long, dst long, weight long")
    assert {r.node: (r.in_degree, r.out_degree) for r in linkfeat.degrees(edges, multi=True).collect()} == {1: (0, 2), 2: (2, 0)}
    assert linkfeat.degrees(edges.limit(0)).count() == 0 and graph.components(edges.limit(0)).count() == 0


def test_bucketed_edges_are_not_shuffled(spark, net):
    _, edges, nodes = net
    tables.write_edges(edges, "edges_by_src", 4)
    plan = spark.table("edges_by_src").join(nodes.hint("MERGE"), F.col("src") == F.col("node"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1
    spark.sql("DROP TABLE edges_by_src")


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


@pytest.mark.parametrize("name", ["host_edges", "neighbor_mean_both", "rates", "cluster_vote", "page_links_owned", "degrees"])
def test_against_sql(spark, name):
    import os

    import duckdb

    d = "/root/testdata/sf0.001"
    con = duckdb.connect()
    for f in os.listdir(d):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{d}/{f}'")
    got = registry.queries()[name](spark, d)
    names = sorted(got.columns)
    want = con.execute(f"SELECT {', '.join(names)} FROM ({registry.oracle_sql()[name]})").fetchall()
    assert sorted(map(str, (tuple(r) for r in got.select(names).collect()))) == sorted(map(str, want))
