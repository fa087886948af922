"""Experiments cover all the rows and settings that they name."""

import inspect

import numpy as np
import pytest
from pyspark.sql import functions as F

from hostgraph.operators import learn
from hostgraph.plans import core, workloads
from hostgraph.sources import profiles


def test_folds_outside_the_range_are_refused(spark):
    rows = spark.createDataFrame([(k, k % 2 == 0, k % 5) for k in range(20)], "host_id long, is_spam boolean, fold int")

    def fit(part):
        return lambda test: test.select("host_id", F.lit(1.0).alias("p"))

    assert learn.oof_predictions(rows, fit, 5).count() == 20
    with pytest.raises(ValueError, match="outside"):
        learn.oof_predictions(rows, fit, 3)
    lost = rows.withColumn("fold", F.when(F.col("host_id") > 0, F.col("fold")))
    with pytest.raises(ValueError, match="outside"):
        learn.oof_predictions(lost, fit, 5)


def test_other_learners_score_every_fold(monkeypatch):
    asked = []
    monkeypatch.setattr(workloads, "doc_features", lambda spark, d: None)
    monkeypatch.setattr(workloads.P, "doc_labels", lambda spark, d: None)
    monkeypatch.setattr(workloads, "line", lambda pred, known, config: pred)
    monkeypatch.setattr(workloads, "union", lambda parts: parts)
    monkeypatch.setattr(learn, "oof_predictions", lambda rows, fit, folds: asked.append(folds))
    workloads.baseline_other_learners(None, None)
    assert asked == [workloads.FOLDS] * 3


def test_nearest_vectors_are_exact_over_all_ids(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(profiles, "KNN_BLOCK", 16)
    rnd = np.random.default_rng(4)
    e = rnd.normal(size=(90, 6)).round(2)
    e[40:50] = e[3]
    ids = np.array([*range(60), *range(900, 930)])
    rows = [(int(i), [float(x) for x in v], int(i % 4)) for i, v in zip(ids, e, strict=True)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {(r.src, r.dst) for r in profiles.emb_knn(spark, str(tmp_path), 5).collect()}
    e = e.astype(np.float32).astype(np.float64)
    unit = e / np.sqrt((e * e).sum(1, keepdims=True))
    cosine = np.round(unit @ unit.T, 12)
    expected = {(int(ids[i]), int(ids[j])) for i in range(90) for j in sorted((j for j in range(90) if j != i), key=lambda j: (-cosine[i, j], ids[j]))[:5]}
    assert got == expected
    base = workloads.negative_control(spark, str(tmp_path)).where("config = 'base'").first()
    assert round(10 * (base.a + base.b + base.c + base.d)) == 90


def test_summary_reaches_the_page_limit_at_any_depth(spark, tmp_path):
    rows = [(k, f"http://a.com/{k}", "") for k in range(60)] + [(100 + k, f"http://b.com/{k}", "") for k in range(12)]
    spark.createDataFrame(rows, "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    got = sorted((r.host_id, r.page_id, r.depth) for r in core.bfs_summary_full(spark, str(tmp_path), 50).collect())
    assert got == [("a.com", k, -(-k // 2)) for k in range(50)] + [("b.com", 100 + k, -(-k // 2)) for k in range(12)]
    assert inspect.signature(core.bfs_summary_full).parameters["max_pages"].default == 400


def test_full_sweep_takes_the_rounds_of_the_walk(spark):
    d = "/root/testdata/sf0.001"
    sweep = {r.node: r.value for r in core.alpha_sweep_full(spark, d).where("round(alpha, 1) = 0.3").collect()}
    walk = {r.node: r.value for r in core.spread("both", spark, d).collect()}
    assert sweep.keys() == walk.keys() and all(abs(sweep[k] - walk[k]) < 1e-5 for k in walk)


def test_experiments_have_the_full_protocol():
    default = lambda f, name: inspect.signature(f).parameters[name].default
    assert (workloads.FOLDS, workloads.BAGS) == (10, 10) == (default(workloads.scored, "folds"), default(workloads.bag_fit, "bags"))
    assert default(workloads.table_bagging, "costs") == default(workloads.table_cost_tree, "costs") == (1, 10, 20, 30, 50)
    assert default(workloads.table_clustering, "shares") == (0.5, 1.0, 2.0)
