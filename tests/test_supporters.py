"""Exact supporters of graphs of any size."""

import random
from pathlib import Path

import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from pyspark.sql.classic.dataframe import DataFrame
from test_additions import SMALL, by_sql

from hostgraph.operators import supporters
from hostgraph.plans import registry
from hostgraph.sources import profiles, tables


def brute(rows, d):
    into = {}
    for a, b in rows:
        into.setdefault(b, set()).add(a)
    out = {}
    for node in {x for row in rows for x in row}:
        seen, edge, sizes = {node}, {node}, []
        for _ in range(d):
            edge = {x for y in edge for x in into.get(y, ())} - seen
            seen |= edge
            sizes.append(len(edge))
        out[node] = tuple(sizes)
    return out


@pytest.mark.parametrize("most", [0, 10_000])
@pytest.mark.parametrize("pairs", [1, 1 << 18])
def test_searches_and_rows_equal_brute_force(spark, monkeypatch, most, pairs):
    monkeypatch.setattr(supporters, "SEARCH_EDGES", most)
    rnd = random.Random(3)
    rows = {(rnd.randrange(90) * 10**11, rnd.randrange(60) * 10**11) for _ in range(300)} | {(0, k * 10**11) for k in range(1, 80)}
    rows = sorted((a, b) for a, b in rows if a != b)
    edges = spark.createDataFrame([*rows, (7, 7), rows[0]], "src long, dst long")
    got = {r[0]: tuple(r[1:]) for r in supporters.supporters_exact(edges, 4, "exact").collect()}
    assert got == brute(rows, 4)
    near = {r[0]: tuple(r[1:]) for r in supporters.supporters_exact(edges, 4).collect()}
    assert near == {n: tuple(sum(s[: k + 1]) for k in range(4)) for n, s in got.items()}
    assert supporters.supporters_exact(edges.limit(0), 3).count() == 0
    if most:
        own = pa.table({"src": [a for a, _ in rows], "dst": [b for _, b in rows]})
        monkeypatch.setattr(supporters, "BLOCK_PAIRS", pairs)
        ids, start, near = supporters.into(type("Frame", (), {"toArrow": lambda self: own})())
        sizes = [tuple(map(int, s)) for block in supporters.ring_sizes(start, near, 0, len(ids), 4) for s in block]
        assert dict(zip(ids.to_pylist(), sizes, strict=True)) == got


def test_names_as_nodes(spark):
    edges = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "a")], "src string, dst string")
    assert {tuple(r) for r in supporters.supporters_exact(edges, 3).collect()} == {(x, 1, 2, 2) for x in "abc"}


def test_graphs_of_over_five_million_edges_are_whole(spark):
    n, fan = 630_000, 8
    edges = spark.range(n).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(1), F.lit(fan))).alias("step")).select("src", ((F.col("src") + F.col("step")) % n).alias("dst"))
    got = supporters.supporters_exact(edges, 2).groupBy("n1", "n2").count().collect()
    assert [tuple(r) for r in got] == [(fan, 2 * fan, n)]


@pytest.mark.parametrize("name", ["bottleneck_by_distance", "bottleneck", "bottleneck_hist", "supporters_exact", "supporters_ring"])
def test_supporter_queries_equal_their_sql(spark, monkeypatch, name):
    want = by_sql(name)
    for most in (0, supporters.SEARCH_EDGES):
        monkeypatch.setattr(supporters, "SEARCH_EDGES", most)
        got = registry.queries()[name](spark, SMALL)
        assert sorted(str([r[c] for c in sorted(got.columns)]) for r in got.collect()) == want


def test_large_inputs_keep_the_partitions_of_their_shuffles(spark, monkeypatch):
    plain = profiles.planted_edges(spark, SMALL)
    want = sorted(map(tuple, plain.collect()))
    monkeypatch.setattr(tables, "WIDE_BYTES", 0)
    wide = profiles.planted_edges(spark, SMALL)
    count = lambda df: df._jdf.queryExecution().executedPlan().toString().count("REPARTITION_BY_NUM")
    assert (count(plain), count(wide)) == (0, 3)
    assert sorted(map(tuple, wide.collect())) == want


def test_partitions_of_large_inputs_grow_with_them(spark, monkeypatch):
    want = sorted(map(tuple, profiles.planted_edges(spark, SMALL).collect()))
    monkeypatch.setattr(tables, "WIDE_BYTES", 0)
    monkeypatch.setattr(tables, "PART_BYTES", 1 << 14)
    size = (Path(SMALL) / "lineitem.parquet").stat().st_size
    wide = profiles.planted_edges(spark, SMALL)
    parts = tables.parts_of(tables.load(spark, SMALL, "lineitem"))
    assert parts == -(-size // (1 << 14)) > 4
    assert wide._jdf.queryExecution().executedPlan().toString().count(f", {parts}), REPARTITION_BY_NUM") == 3
    assert sorted(map(tuple, wide.collect())) == want


@pytest.mark.parametrize("name", ["bottleneck_hist", "supporters_ring"])
def test_supporter_queries_of_large_inputs_equal_their_sql(spark, monkeypatch, name):
    monkeypatch.setattr(tables, "WIDE_BYTES", 0)
    monkeypatch.setattr(tables, "PART_BYTES", 1 << 14)
    got = registry.queries()[name](spark, SMALL)
    assert sorted(str([r[c] for c in sorted(got.columns)]) for r in got.collect()) == by_sql(name)


@pytest.mark.parametrize("name", ["bottleneck_hist", "supporters_ring"])
def test_the_driver_collects_a_graph_in_parts(spark, monkeypatch, name):
    sizes, collect = [], DataFrame.toArrow
    monkeypatch.setattr(supporters, "COLLECT_EDGES", 100, raising=False)
    monkeypatch.setattr(DataFrame, "toArrow", lambda self: sizes.append((rows := collect(self)).num_rows) or rows)
    got = registry.queries()[name](spark, SMALL)
    assert sorted(str([r[c] for c in sorted(got.columns)]) for r in got.collect()) == by_sql(name)
    assert sum(sizes) > 800 and max(sizes) < 200
