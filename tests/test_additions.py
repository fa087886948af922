"""Streams with late rows and scores, exact bags, trigrams in the row, sinks, and where intermediate files go."""

import math
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from hostgraph.operators import content, learn
from hostgraph.plans import registry
from hostgraph.sources import tables

SMALL = "/root/testdata/sf0.001"


def by_sql(name):
    con = duckdb.connect()
    for table in tables.TABLES:
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{SMALL}/{table}.parquet')")
    held = con.execute(registry.oracle_sql()[name])
    names = [x[0] for x in held.description]
    return sorted(map(str, ([row[k] for k in sorted(range(len(names)), key=names.__getitem__)] for row in held.fetchall())))


@pytest.mark.parametrize("name", ["stream_late_data", "stream_scoring", "udaf_f_measure", "join_broadcast_terms", "paired_fold_test", "smoothing_passes", "trigram_stats", "corpus_precision_recall"])
def test_queries_equal_their_sql(spark, name):
    got = registry.queries()[name](spark, SMALL)
    assert sorted(str([r[c] for c in sorted(got.columns)]) for r in got.collect()) == by_sql(name)


def test_trigrams_are_counted_in_the_row(spark):
    texts = {1: "a b c a b c a b c", 2: "a b", 3: "", 4: "x y z", 5: " ".join("pq"[k % 3 == 0] for k in range(200))}
    rows = spark.createDataFrame([(k, t.split()) for k, t in texts.items()] + [(6, None)], "page_id long, tokens array<string>")
    got = {r.page_id: (r.tri_likelihood, r.tri_entropy) for r in content.trigram_stats(rows).collect()}
    for k, t in texts.items():
        w = t.split()
        n = Counter(zip(w, w[1:], w[2:], strict=False))
        total = sum(n.values())
        share = [c / total for c in n.values()]
        expected = (-sum(map(math.log, share)) / len(share), -sum(p * math.log(p) for p in share)) if total else (0.0, 0.0)
        assert got[k] == pytest.approx(expected, abs=1e-9)
    assert got[6] == (0.0, 0.0)


def test_bootstrap_sets_have_the_original_size(spark):
    rows = spark.createDataFrame([(k, k > 30, float(k), float(k % 7)) for k in range(60)], "host_id long, is_spam boolean, x double, y double")
    drawn = learn.bootstrap_rows(rows, 4).groupBy("bag").agg(F.count("*").alias("n"), F.count_distinct("host_id").alias("kinds")).collect()
    assert [r.n for r in drawn] == [60] * 4 and all(25 < r.kinds < 50 for r in drawn)
    bag = learn.fit_exact_bag(rows, ["x", "y"], 1, 3, 2)
    votes = {r.host_id: r.p for r in learn.bag_vote(bag, rows, ["x", "y"]).collect()}
    assert len(bag) == 3 and votes[0] == 0 and votes[59] == 1 and all(round(3 * p, 6) in (0, 1, 2, 3) for p in votes.values())


def test_sources_and_sinks_give_rows_back(spark, tmp_path):
    rows = spark.createDataFrame([(1, "a", 2), (2, "b", 2), (3, None, 5)], "id long, name string, part int")
    for kind in ("parquet", "json", "orc"):
        tables.write(rows, f"{tmp_path}/{kind}", kind, ("part",))
        back = tables.read(spark, f"{tmp_path}/{kind}", kind, rows.schema)
        assert sorted(map(tuple, back.select(rows.columns).collect()), key=str) == sorted(map(tuple, rows.collect()), key=str)
    tables.write(rows, f"{tmp_path}/csv", "csv")
    assert tables.read(spark, f"{tmp_path}/csv", "csv", rows.schema).count() == 3
    rows.select(F.coalesce("name", F.lit(""))).coalesce(1).write.option("compression", "gzip").text(f"{tmp_path}/text")
    assert sorted(r.value for r in tables.read(spark, f"{tmp_path}/text", "text").collect()) == ["", "a", "b"]


def test_edge_export_names_the_classes_of_both_ends(spark, tmp_path):
    edges = spark.createDataFrame([(1, 2, 3), (2, 9, 1)], tables.EDGES)
    labels = spark.createDataFrame([(1, True), (2, False)], tables.LABELS)
    tables.export_edges(edges, labels, f"{tmp_path}/drawn")
    back = spark.read.option("header", True).option("inferSchema", True).csv(f"{tmp_path}/drawn").select("src", "dst", "weight", "src_spam", "dst_spam")
    assert sorted(map(tuple, back.collect())) == [(1, 2, 3, True, False), (2, 9, 1, False, None)]


def test_small_tables_are_spread_over_the_cores(spark, tmp_path):
    spark.range(100).coalesce(1).write.parquet(f"{tmp_path}/one")
    spark.range(100).repartition(8).write.parquet(f"{tmp_path}/many")
    cores = spark.sparkContext.defaultParallelism
    assert tables.spread(spark.read.parquet(f"{tmp_path}/one")).rdd.getNumPartitions() == cores
    many = spark.read.parquet(f"{tmp_path}/many")
    assert tables.spread(many) is many
    assert tables.shared_folder(spark) == spark.conf.get("spark.checkpoint.dir")
