"""Incremental upkeep of link counts from a stream of crawl events."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostgraph.sources.tables import shared_folder

SCHEMA = "event_id BIGINT, ts TIMESTAMP, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream of Parquet files."""
    return spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def links(events: DataFrame) -> DataFrame:
    """Each event links its user to the ``k`` of its properties."""
    return events.select("event_id", "ts", F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"))


def folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there and returns its result; each batch replaces what complete mode has written, or adds to it."""
    spark, base = stream.sparkSession, folder(stream.sparkSession)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/{'all' if mode == 'complete' else number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").foreachBatch(keep).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", True).parquet(f"{base}/out")


def stream_tumbling(spark, d):
    """New link weight by day."""
    day = F.window("ts", "1 day")
    return drained(links(source(spark, d)).withWatermark("ts", "1 hour").groupBy(day.alias("w")).agg(F.count("dst").alias("links")).select(F.col("w.start").alias("start"), "links"))


def stream_sliding(spark, d):
    return drained(links(source(spark, d)).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count("dst").alias("links")).select(F.col("w.start").alias("start"), "links"))


def stream_session(spark, d):
    """Bursts of a user's links: sessions with gaps under an hour."""
    return drained(links(source(spark, d)).withWatermark("ts", "1 hour").groupBy("src", F.session_window("ts", "1 hour").alias("w")).agg(F.count("*").alias("links")).select("src", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "links"))


def stream_dedup(spark, d):
    """An event that is sent again within the watermark counts once."""
    events = links(source(spark, d)).withColumn("again", F.explode(F.array(F.lit(0), F.lit(1))))
    return drained(events.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "src", "dst"), "append")


def stream_static_join(spark, d):
    """Links to labelled targets, joined with a static label table."""
    labels = spark.range(100).select(F.col("id").alias("dst"), (F.col("id") % 8 == 0).alias("is_spam"))
    return drained(links(source(spark, d)).join(labels, "dst").groupBy("src").agg(F.count_if("is_spam").alias("spam"), F.count("*").alias("links")))


def stream_edge_upkeep(spark, d):
    """Neighbour counts by source in custom state: a map of targets, emitted whole on each update."""

    def update(key, frames, state):
        held = dict(zip(*state.get, strict=True)) if state.exists else {}
        for frame in frames:
            for dst, n in frame["dst"].value_counts().items():
                held[int(dst)] = held.get(int(dst), 0) + int(n)
        state.update((list(held), list(held.values())))
        yield pd.DataFrame({"src": [key[0]] * len(held), "dst": list(held), "weight": list(held.values())})

    rows = links(source(spark, d)).where("dst IS NOT NULL").groupBy("src").applyInPandasWithState(update, "src long, dst long, weight long", "dst array<long>, n array<long>", "update", "NoTimeout")
    return drained(rows, "update").groupBy("src", "dst").agg(F.max("weight").alias("weight"))


def stream_stream_join(spark, d):
    """Purchases within six hours after a click of the same user, both sides streams."""
    own = source(spark, d)
    clicks = own.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("click_ts")).withWatermark("click_ts", "2 hours")
    buys = own.where("event_type = 'purchase'").select("event_id", "user_id", "ts").withWatermark("ts", "2 hours")
    near = F.expr("u = user_id AND ts >= click_ts AND ts <= click_ts + INTERVAL 6 HOURS")
    return drained(buys.join(clicks, near).select("event_id", "click_ts"), "append").groupBy("event_id").agg(F.count("*").alias("clicks"))


def replayed(parts: list[DataFrame]) -> DataFrame:
    """A stream whose batches are the given tables, in that order: each is a file, and a batch takes one."""
    spark, base = parts[0].sparkSession, folder(parts[0].sparkSession)
    for k, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{base}/{k}")
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(base)


def stream_late_data(spark, d):
    """Links by day of a stream that sends every seventh event of its first half again at the end: behind the watermark, so they are dropped and counted."""
    events = links(spark.read.schema(SCHEMA).parquet(f"{d}/events.parquet"))
    middle = events.agg(F.expr("percentile_approx(unix_micros(ts), 0.5)").alias("t")).first()["t"] or 0
    first, early = events.where(F.unix_micros("ts") <= middle), F.unix_micros("ts") <= middle - 2 * 86_400_000_000
    late = events.where(early & (F.col("event_id") % 7 == 0))
    stream = replayed([first, events.where(F.unix_micros("ts") > middle), late])
    base, dropped = folder(spark), []

    def keep(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.parquet(f"{base}/out/{number}")

    days = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("dst").alias("links")).select(F.col("w.start").alias("start"), "links")
    query = days.writeStream.outputMode("update").option("checkpointLocation", f"{base}/state").foreachBatch(keep).trigger(availableNow=True).start()
    query.awaitTermination()
    for progress in query.recentProgress:
        dropped += [int(x["numRowsDroppedByWatermark"]) for x in progress["stateOperators"]]
    out = spark.read.schema("start timestamp, links long, batch int").option("recursiveFileLookup", True).parquet(f"{base}/out")
    held = out.groupBy("start").agg(F.max_by("links", "batch").alias("links"))
    # a day's late rows reach the state operator as one row a task, so they are told from 0 alone
    return held.withColumn("late_seen", F.lit(sum(dropped) > 0))


def stream_scoring(spark, d):
    """Incremental scoring: each batch updates link counts of the users that it touches and scores them by a tree compiled to SQL; the last score of a user stands."""
    from hostgraph.operators import learn

    known = spark.range(1, 201).select(F.col("id").alias("host_id"), F.col("id").cast("double").alias("links"), (F.col("id") % 10).cast("double").alias("other"), (F.col("id") > 100).alias("is_spam"))
    tree = learn.tree_exprs(learn.fit_tree(known, ["links", "other"], 1, 1), ["links", "other"])[0]
    events = links(spark.read.schema(SCHEMA).parquet(f"{d}/events.parquet"))
    stream, base = replayed([events.where(F.col("event_id") % 3 == k) for k in range(3)]), folder(spark)

    def score(batch: DataFrame, number: int) -> None:
        batch.select("src", "links", F.expr(tree.replace("`other`", "0D")).alias("p"), F.lit(number).alias("batch")).write.mode("overwrite").parquet(f"{base}/out/{number}")

    counts = stream.groupBy("src").agg(F.count("dst").alias("links"))
    counts.writeStream.outputMode("update").option("checkpointLocation", f"{base}/state").foreachBatch(score).trigger(availableNow=True).start().awaitTermination()
    out = spark.read.schema("src long, links long, p double, batch int").option("recursiveFileLookup", True).parquet(f"{base}/out")
    return out.groupBy("src").agg(F.max_by(F.struct("links", "p"), "batch").alias("s")).select("src", "s.links", "s.p")


QUERIES = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_dedup, stream_static_join, stream_edge_upkeep, stream_stream_join, stream_late_data, stream_scoring)}
