"""The given tables as web data: pages, links, hosts, labels, predictions and a query log."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hostgraph.operators import graph
from hostgraph.sources.tables import cut, deal, load, parts_of, spread

WORD = r"[\p{L}\p{N}]+"
#: The planted rule's multipliers and cuts, in thousandths and hundredths.
SPAM_KEY, SPAM_CUT, HIT_KEY, HIT_CUT, FALSE_CUT = 2654435761, 125, 97, 787, 57
KEEP_NORMAL, KEEP_FROM_SPAM, KEEP_TO_SPAM = 18, 10, 2
#: Vectors that are compared with as many others at once.
KNN_BLOCK = 512
#: Parts of host names that tell spam.
SPAM_NAMES = ("pills", "casino", "bets", "adult", "ads-track", "spam-farm")


def tokens(column) -> F.Column:
    return F.regexp_extract_all(F.lower(column), F.lit(WORD), F.lit(0))


def web_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), "html")


def web_links_owned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graph.page_links(load(spark, sf_dir, "pages"), "owned")


def web_host_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graph.host_edges(web_links_owned(spark, sf_dir), web_pages(spark, sf_dir).select("page_id", F.col("host").alias("host_id")))


def order_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("page_id"), F.col("o_custkey").alias("host_id"))


def order_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    along = Window.partitionBy("l_partkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber")
    items = load(spark, sf_dir, "lineitem")
    items = deal(items.select("l_partkey", "l_shipdate", "l_orderkey", "l_linenumber"), parts_of(items), "l_partkey")
    links = items.select(F.col("l_orderkey").alias("src"), F.lead("l_orderkey").over(along).alias("dst"))
    return links.where("dst IS NOT NULL AND src <> dst")


def order_host_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return graph.host_edges(order_links(spark, sf_dir), order_pages(spark, sf_dir), parts=parts_of(load(spark, sf_dir, "lineitem")))


def is_planted(host) -> F.Column:
    return (host * F.lit(SPAM_KEY)) % 1000 < SPAM_CUT


def planted_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return order_pages(spark, sf_dir).select("host_id").distinct().select("host_id", is_planted(F.col("host_id")).alias("is_spam"))


def planted_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, t = F.col("src"), F.col("dst")
    r = (s * 40503 + t * 7919) % 100
    spam_s, spam_t = is_planted(s), is_planted(t)
    keep = F.when(spam_s & spam_t, F.lit(100)).when(spam_s, F.lit(KEEP_FROM_SPAM)).when(spam_t, F.lit(KEEP_TO_SPAM)).otherwise(F.lit(KEEP_NORMAL))
    return order_host_edges(spark, sf_dir).where(r < keep)


def planted_predictions(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = F.when(F.col("is_spam"), F.lit(HIT_CUT)).otherwise(F.lit(FALSE_CUT))
    return planted_labels(spark, sf_dir).select("host_id", ((F.col("host_id") * HIT_KEY) % 1000 < cut).cast("double").alias("p"))


def folds(hosts: DataFrame, n: int = 10) -> DataFrame:
    """``fold``: a host's share of n by integer hash, the same on any cluster."""
    return hosts.withColumn("fold", (F.floor(F.col("host_id") * F.lit(40503) / 16) % n).cast("int"))


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "documents").select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line"))
    return lines.where(F.length("line") > 30)


def doc_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Later documents point at the first that has a line of theirs, weighted by shared lines."""
    lines = doc_lines(spark, sf_dir)
    first = lines.groupBy("line").agg(F.min("doc_id").alias("dst"))
    return lines.join(first, "line").where("doc_id <> dst").groupBy(F.col("doc_id").alias("src"), "dst").agg(F.count("*").alias("weight"))


def doc_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "labels").select(F.col("doc_id").alias("host_id"), (F.col("quality") == 0).alias("is_spam"))


def doc_votes(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = load(spark, sf_dir, "labels")
    one = labels.select("doc_id", F.lit(1).alias("assessor"), F.when(F.col("quality") == 0, "spam").otherwise("normal").alias("verdict"))
    return one.unionByName(labels.select("doc_id", F.lit(2).alias("assessor"), F.when(F.col("toxic") == 1, "spam").otherwise("normal").alias("verdict")))


def query_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "conversations").where("role = 'user'").select(F.explode(tokens(F.col("text"))).alias("term"))


def doc_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spread(load(spark, sf_dir, "documents")).select(F.col("doc_id").alias("page_id"), tokens(F.col("text")).alias("tokens"))


def vector_blocks(vectors: DataFrame) -> DataFrame:
    """``ids, units``: up to KNN_BLOCK vectors a row by rising id, scaled to length 1 (a zero vector stays), as bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, KNN_BLOCK):
                part = batch.slice(i, KNN_BLOCK)
                ids = part.column("vec_id").to_numpy()
                order = np.argsort(ids, kind="stable")
                e = np.array(part.column("e").to_pylist(), np.float64)[order]
                norm = np.sqrt((e * e).sum(1, keepdims=True))
                yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (ids[order], e / np.where(norm > 0, norm, 1))], names=["ids", "units"])

    return vectors.mapInArrow(run, "ids binary, units binary")


def emb_knn(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """The k nearest vectors by cosine (12 decimals, least id on ties) of every vector, exact: all blocks against all blocks, k candidates of each kept."""
    v = load(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), F.expr("transform(embedding, x -> double(x))").alias("e"))
    blocks = cut(vector_blocks(v))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                src, one, dst, two = (np.frombuffer(batch.column(x)[row].as_buffer(), kind) for x, kind in (("ids", np.int64), ("units", np.float64), ("far_ids", np.int64), ("far_units", np.float64)))
                cosine = np.round(one.reshape(len(src), -1) @ two.reshape(len(dst), -1).T, 12)
                cosine[src[:, None] == dst[None, :]] = -np.inf
                best = np.argsort(-cosine, axis=1, kind="stable")[:, :k]
                value = np.take_along_axis(cosine, best, 1).ravel()
                real = np.isfinite(value)
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(src, best.shape[1])[real]), pa.array(dst[best].ravel()[real]), pa.array(value[real])], names=["src", "dst", "cosine"])

    far = blocks.select(F.col("ids").alias("far_ids"), F.col("units").alias("far_units"))
    near = blocks.crossJoin(far).mapInArrow(run, "src long, dst long, cosine double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cosine"), "dst"))
    return near.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst", F.lit(1).cast("long").alias("weight"))


def event_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links between the ``k`` of a user's consecutive events."""
    k = F.get_json_object("props", "$.k").cast("long")
    events = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", k.alias("k"))
    along = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return events.select("ts", F.lag("k").over(along).alias("src"), F.col("k").alias("dst")).where("src IS NOT NULL AND dst IS NOT NULL AND src <> dst")
