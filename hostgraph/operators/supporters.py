"""Supporters: how many nodes reach a node over shortest paths of a length, exactly and by sketches."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hostgraph.functions.columns import ratio
from hostgraph.operators.linkfeat import simple
from hostgraph.sources.tables import cut

#: Fixed value: the correction of probabilistic counting for the lowest zero bit.
PHI = 0.77351
#: Edges up to which the graph is sent whole to every task (12 bytes an edge and node or so).
SEARCH_EDGES = 10_000_000
#: Edges that the driver collects at once, about.
COLLECT_EDGES = 1 << 20
#: Pairs of a search's start and a node that one step of a block of searches holds, about.
BLOCK_PAIRS = 1 << 18


def into(*parts: DataFrame) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """The nodes of a simple graph, given as parts of its edges, and for each of them by place where its in-neighbours' places start and what they are. Parts are collected and coded one at a time."""
    coded = []
    for part in parts:
        rows = part.toArrow()
        ends = [rows.column(c) for c in ("src", "dst")]
        ids = pa.chunked_array([x for end in ends for x in end.chunks], ends[0].type).unique()
        coded.append((ids, *(pc.index_in(end, value_set=ids).to_numpy() for end in ends)))
        del rows, ends
        pa.default_memory_pool().release_unused()
    ids = pa.chunked_array([x for x, _, _ in coded]).unique()
    links, at = np.empty(sum(len(src) for _, src, _ in coded), np.int64), 0
    while coded:
        own, src, dst = coded.pop()
        place = pc.index_in(own, value_set=ids).to_numpy().astype(np.int64)
        links[at : at + len(src)] = (place[dst] << 32) + place[src]
        at += len(src)
    links.sort()
    start = np.searchsorted(links, np.arange(len(ids) + 1) << 32)
    return ids, start, (links & 0xFFFFFFFF).astype(np.int32)


def ring_sizes(start: np.ndarray, near: np.ndarray, low: int, high: int, d: int) -> Iterator[np.ndarray]:
    """For nodes low..high - 1 how many others are at distance 1..d, a row a node, by breadth-first searches of as many nodes at once as about BLOCK_PAIRS pairs allow."""
    n, size = len(start) - 1, 64
    while low < high:
        block = min(size, high - low)
        edge_of = np.arange(block)
        bounds, at, most = np.arange(block + 1) * n, np.arange(low, low + block), 1
        seen = edge_of * n + at
        out = np.zeros((block, d), np.int64)
        for k in range(d):
            fan = start[at + 1] - start[at]
            total = int(fan.sum())
            most = max(most, total)
            if total > 8 * BLOCK_PAIRS and block > 1:
                break
            pairs = near[np.repeat(start[at] - np.cumsum(fan) + fan, fan) + np.arange(total)] + np.repeat(edge_of * n, fan)
            pairs.sort()
            fresh = np.ones(total, bool)
            fresh[1:] = pairs[1:] != pairs[:-1]
            pairs = pairs[fresh]
            spot = np.searchsorted(pairs, seen)
            known = spot[pairs[np.minimum(spot, len(pairs) - 1)] == seen] if len(pairs) else spot[:0]
            pairs = np.delete(pairs, known)
            out[:, k] = np.diff(np.searchsorted(pairs, bounds))
            if k + 1 < d:
                seen = np.sort(np.concatenate([seen, pairs]), kind="stable")
                edge_of = np.repeat(np.arange(block), out[:, k])
                at = pairs - edge_of * n
        else:
            yield out
            low += block
        size = max(1, min(4096, block * BLOCK_PAIRS // most))


def rings_by_search(own: DataFrame, d: int, edges: int) -> DataFrame:
    """``node, n1..nd`` at each distance: every task gets the whole graph and searches from its share of the nodes."""
    spark = own.sparkSession
    n = -(-edges // COLLECT_EDGES)
    ids, start, near = into(*(own.where(F.pmod(F.xxhash64("src", "dst"), F.lit(n)) == k) for k in range(n)) if n > 1 else (own,))
    graph = spark.sparkContext.broadcast((ids, start, near))
    names = ["node", *(f"n{k}" for k in range(1, d + 1))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, start, near = graph.value
        for batch in batches:
            for low, high in zip(*(batch.column(c).to_pylist() for c in ("low", "high")), strict=True):
                for out in ring_sizes(start, near, low, high, d):
                    yield pa.RecordBatch.from_arrays([ids.slice(low, len(out)), *(pa.array(c) for c in out.T.copy())], names=names)
                    low += len(out)

    tasks = 8 * spark.sparkContext.defaultParallelism
    share = max(1, -(-len(ids) // tasks))
    low = F.col("id") * share
    shares = spark.range(0, -(-len(ids) // share), 1, tasks).select(low.alias("low"), F.least(low + share, F.lit(len(ids))).alias("high"))
    kind = own.schema["src"].dataType.simpleString()
    return shares.mapInArrow(run, f"node {kind}, " + ", ".join(f"{c} long" for c in names[1:]))


def rings_by_rows(own: DataFrame, d: int) -> DataFrame:
    """The same by joins of one row a pair, for graphs of any size. The last ring is counted only; those before it are stored."""
    edge = own.select(F.col("dst").alias("node"), F.col("src").alias("by"))
    rings, seen = [edge], edge
    for k in range(2, d + 1):
        step = edge.join(own, edge["by"] == own["dst"]).select("node", F.col("src").alias("by")).where("node <> by").distinct()
        edge = step.join(seen, ["node", "by"], "left_anti")
        if k < d:
            edge = cut(edge)
            seen = seen.unionByName(edge)
        rings.append(edge)
    out = own.select(F.col("src").alias("node")).union(own.select("dst")).distinct()
    for k, ring in enumerate(rings, 1):
        out = out.join(ring.groupBy("node").agg(F.count("*").alias(f"n{k}")), "node", "left")
    return out.na.fill(0, [f"n{k}" for k in range(1, d + 1)])


def within(rings: DataFrame, d: int) -> DataFrame:
    """Sizes up to each distance from sizes at it."""
    return rings.withColumns({f"n{k}": reduce(Column.__add__, (F.col(f"n{j}") for j in range(1, k + 1))) for k in range(1, d + 1)})


def supporters_exact(edges: DataFrame, d: int = 4, mode: str = "within") -> DataFrame:
    """``node, n1..nd``; ``within``: at most k links away, ``exact``: k. The work is that of all searches, quadratic in the worst case; graphs of more than SEARCH_EDGES edges are joined as rows."""
    own = simple(edges).where("src <> dst")
    kind = own.select("src").union(own.select("dst")).schema["src"].dataType
    own = cut(own.select(F.col("src").cast(kind).alias("src"), F.col("dst").cast(kind).alias("dst")))
    n = own.count()
    rings = rings_by_search(own, d, n) if n <= SEARCH_EDGES else rings_by_rows(own, d)
    return within(rings, d) if mode == "within" else rings


def masks(nodes: DataFrame, copies: int) -> DataFrame:
    """Each node's bit in each of ``copies`` sketches: the lowest set bit of an integer hash, so bit k has chance 2^-(k+1)."""
    copy = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("copy")
    x = F.pmod((F.col("node") + 1) * F.lit(40503) + (F.col("copy") + 1) * F.lit(7919) + F.pmod((F.col("node") + 11) * (F.col("copy") + 13) * 30011, F.lit(65521)) * F.lit(257), F.lit(1 << 30))
    x = F.pmod(F.pmod(x, F.lit(32749)) * F.lit(48271) + F.floor(x / 32749), F.lit(2147483647))
    low = x.bitwiseAND(-x)
    return nodes.select("node", copy).select("node", "copy", F.when(x == 0, F.lit(1 << 30)).otherwise(low).alias("mask"))


def bit_floods(edges: DataFrame, nodes: DataFrame, d: int, copies: int) -> DataFrame:
    """``node, copy, m0..md``: sketches of what reaches a node within k links, ORed along the links d times."""
    own = cut(simple(edges))
    state = masks(nodes, copies).withColumnRenamed("mask", "m0")
    for k in range(1, d + 1):
        state = cut(state)
        got = state.select(F.col("node").alias("src"), "copy", F.col(f"m{k - 1}").alias("m")).join(own, "src").groupBy(F.col("dst").alias("node"), "copy").agg(F.bit_or("m").alias("got"))
        state = state.join(got, ["node", "copy"], "left").withColumn(f"m{k}", F.col(f"m{k - 1}").bitwiseOR(F.coalesce("got", F.lit(0)))).drop("got")
    return state


def supporters_bitmask(edges: DataFrame, nodes: DataFrame, d: int = 4, copies: int = 32) -> DataFrame:
    """``node, n1..nd`` within k links, estimated from the mean position of the lowest zero bit (relative error about 0.78 / sqrt(copies)); the node itself is taken off."""
    # the lowest zero bit of m is the lowest set bit of m + 1 that m lacks
    zero = lambda m: F.round(F.log2(F.bitwise_not(m).bitwiseAND(m + 1)), 0)
    state = bit_floods(edges, nodes, d, copies)
    return state.groupBy("node").agg(*(F.greatest(F.pow(F.lit(2.0), F.avg(zero(F.col(f"m{k}")))) / PHI - 1, F.lit(0.0)).alias(f"n{k}") for k in range(1, d + 1)))


def supporters_hll(edges: DataFrame, nodes: DataFrame, d: int = 4, lg_k: int = 12) -> DataFrame:
    """The same with HLL sketches (relative error about 1.04 / sqrt(2^lg_k))."""
    own = cut(simple(edges))
    state = nodes.groupBy("node").agg(F.hll_sketch_agg("node", F.lit(lg_k)).alias("s0"))
    for k in range(1, d + 1):
        state = cut(state)
        got = state.select(F.col("node").alias("src"), F.col(f"s{k - 1}").alias("s")).join(own, "src").groupBy(F.col("dst").alias("node")).agg(F.hll_union_agg("s").alias("got"))
        state = state.join(got, "node", "left").withColumn(f"s{k}", F.when(F.col("got").isNull(), F.col(f"s{k - 1}")).otherwise(F.hll_union(f"s{k - 1}", "got"))).drop("got")
    return state.select("node", *((F.hll_sketch_estimate(f"s{k}") - 1).cast("double").alias(f"n{k}") for k in range(1, d + 1)))


def bottleneck(supporters: DataFrame, d: int) -> DataFrame:
    """The least growth of the neighbourhood over distances 1..d, the node itself being the first."""
    size = lambda k: F.lit(1.0) if k == 0 else F.col(f"n{k}") + 1
    growth = [ratio(size(k), size(k - 1)) for k in range(1, d + 1)]
    return supporters.select("node", (F.least(*growth) if d > 1 else growth[0]).alias("bottleneck"))
