"""Relational operators that the methods' users need, each on the engine's own tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.functions.columns import register
from hostgraph.operators.graph import HREF
from hostgraph.plans import core
from hostgraph.sources import profiles as P
from hostgraph.sources.tables import TABLES, load


def filter_project(spark, d):
    return P.planted_edges(spark, d).where((F.col("weight") >= 2) & ~F.col("src").eqNullSafe(F.col("dst"))).select("src", "dst", F.when(F.col("weight") > 2, "heavy").otherwise("light").alias("kind"))


def join_edges_state(spark, d):
    """Edges with the state of their source by a sort-merge join."""
    state = P.planted_predictions(spark, d).select(F.col("host_id").alias("src"), "p")
    return P.planted_edges(spark, d).join(state.hint("MERGE"), "src").groupBy("dst").agg(F.sum("p").alias("mass"))


def join_semi(spark, d):
    return P.planted_labels(spark, d).join(P.planted_edges(spark, d).where("weight >= 2").select(F.col("src").alias("host_id")), "host_id", "left_semi")


def join_anti(spark, d):
    return P.planted_labels(spark, d).join(P.planted_edges(spark, d).where("weight >= 2").select(F.col("src").alias("host_id")), "host_id", "left_anti")


def join_outer(spark, d):
    docs = load(spark, d, "documents").select(F.col("doc_id").alias("host_id"), "source")
    return docs.join(P.doc_labels(spark, d), "host_id", "full").groupBy("source").agg(F.count("*").alias("hosts"), F.count("is_spam").alias("labelled"))


def join_range(spark, d):
    """Scores in bands: a range join with a table of ten bands."""
    bands = spark.range(10).select((F.col("id") / 10).alias("low"), ((F.col("id") + 1) / 10).alias("high"))
    scores = load(spark, d, "customer").select(((F.col("c_custkey") * 37) % 1000 / 1000).alias("p"))
    return scores.join(F.broadcast(bands), (F.col("p") >= F.col("low")) & (F.col("p") < F.col("high"))).groupBy("low").agg(F.count("*").alias("n"))


def join_asof(spark, d):
    """Each purchase with the user's latest click before it: a union and one window instead of an inequality join."""
    events = load(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "kind", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    both = events.where("event_type IN ('click', 'purchase')").select("user_id", "ts", "event_id", (F.col("event_type") == "purchase").cast("int").alias("kind"))
    led = both.withColumn("click_ts", F.last(F.when(F.col("kind") == 0, F.col("ts")), True).over(w))
    return led.where("kind = 1").select("event_id", "user_id", "ts", "click_ts")


def join_interval(spark, d):
    """Purchases with the user's clicks within the six hours before."""
    events = load(spark, d, "events")
    clicks = events.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"))
    buys = events.where("event_type = 'purchase'").select("user_id", "event_id", "ts")
    near = (F.col("click_ts") <= F.col("ts")) & (F.col("click_ts") >= F.col("ts") - F.expr("INTERVAL 6 HOURS"))
    return buys.join(clicks, "user_id").where(near).groupBy("event_id").agg(F.count("*").alias("clicks"))


def join_broadcast_terms(spark, d):
    """Words of documents among the most popular terms, a table of at most 1,000 rows that every task holds."""
    words = P.doc_tokens(spark, d).select("page_id", F.explode("tokens").alias("term"))
    return words.join(F.broadcast(core.popular_terms(spark, d)), "term").groupBy("rank").agg(F.count("*").alias("n"), F.count_distinct("page_id").alias("pages"))


def udaf_f_measure(spark, d):
    """F by fold as an aggregate of our own, a grouped pandas UDF over the rows' outcomes: counts are summed first, so a group is four rows."""

    def f_of(kind: pd.Series, n: pd.Series) -> float:
        held = n.groupby(kind).sum()
        hit, wrong = held.get("hit", 0), held.get("false alarm", 0) + held.get("missed", 0)
        return float(2 * hit / (2 * hit + wrong)) if hit else 0.0

    flag = F.col("p") >= 0.5
    kind = F.when(F.col("is_spam"), F.when(flag, "hit").otherwise("missed")).otherwise(F.when(flag, "false alarm").otherwise("kept"))
    rows = P.folds(P.planted_predictions(spark, d)).join(P.planted_labels(spark, d), "host_id").groupBy("fold", kind.alias("kind")).agg(F.count("*").alias("n"))
    return rows.groupBy("fold").agg(F.round(F.pandas_udf(f_of, "double")("kind", "n"), 6).alias("f"))


def agg_distinct(spark, d):
    return P.planted_edges(spark, d).groupBy("src").agg(F.count_distinct("dst").alias("targets"), F.max("weight").alias("heaviest"))


def agg_approx(spark, d):
    return P.planted_edges(spark, d).groupBy((F.col("src") % 10).alias("bucket")).agg(F.approx_count_distinct("dst").alias("targets"), F.percentile_approx("weight", 0.5).alias("median"))


def doc_facts(spark, d) -> DataFrame:
    return load(spark, d, "documents").select("doc_id", "source", "lang", "n_chars")


def agg_rollup(spark, d):
    return doc_facts(spark, d).rollup("source", "lang").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


def agg_cube(spark, d):
    return doc_facts(spark, d).cube("source", "lang").agg(F.count("*").alias("docs"))


def agg_grouping_sets(spark, d):
    return doc_facts(spark, d).groupingSets([["source"], ["lang"], []], "source", "lang").agg(F.count("*").alias("docs"))


def agg_pivot(spark, d):
    return doc_facts(spark, d).groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).na.fill(0)


def win_rank(spark, d):
    w = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    ranks = {"nth": F.row_number(), "rank": F.rank(), "dense": F.dense_rank(), "quarter": F.ntile(4)}
    return doc_facts(spark, d).select("doc_id", *(f.over(w).alias(name) for name, f in ranks.items()), F.round(F.percent_rank().over(w), 6).alias("percent"), F.round(F.cume_dist().over(w), 6).alias("cume"))


def win_lead_links(spark, d):
    return P.order_links(spark, d).groupBy("src", "dst").agg(F.count("*").alias("n"))


def win_running(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return load(spark, d, "events").select("event_id", F.count("*").over(w).alias("nth"), F.min("event_id").over(w).alias("least"))


def topk_spam_hosts(spark, d):
    """The ten hosts with most flagged in-neighbours: a report, so a top k."""
    flagged = P.planted_predictions(spark, d).where("p >= 0.5").select(F.col("host_id").alias("src"))
    return P.planted_edges(spark, d).join(flagged, "src").groupBy(F.col("dst").alias("host_id")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "host_id").limit(10)


def set_union(spark, d):
    return P.doc_labels(spark, d).select("host_id").union(load(spark, d, "documents").where("lang = 'en'").select("doc_id")).distinct()


def set_intersect(spark, d):
    return P.doc_labels(spark, d).select("host_id").intersect(load(spark, d, "documents").where("lang = 'en'").select("doc_id"))


def set_except(spark, d):
    return load(spark, d, "documents").select(F.col("doc_id").alias("host_id")).exceptAll(P.doc_labels(spark, d).select("host_id"))


def fn_string(spark, d):
    url = load(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), "url")
    return url.select("page_id", "host", F.substring_index("host", ".", -1).alias("tld"), F.upper("host").alias("upper"), F.translate("host", ".-", "__").alias("flat"), F.length("url").alias("size"))


def fn_date(spark, d):
    return load(spark, d, "events").select("event_id", F.date_trunc("day", "ts").alias("day"), F.hour("ts").alias("hour"), F.dayofyear("ts").alias("nth"))


def fn_math(spark, d):
    w = F.col("weight").cast("double")
    return P.planted_edges(spark, d).select("src", "dst", F.round(F.log(w + 1), 6).alias("ln"), F.round(F.log2(w + 1), 6).alias("lg"), F.round(F.sqrt(w), 6).alias("root"), F.pmod("src", F.lit(7)).alias("rest"))


def fn_array(spark, d):
    t = F.col("tokens")
    return P.doc_tokens(spark, d).select("page_id", F.size(t).alias("n"), F.size(F.filter(t, lambda x: F.length(x) > 6)).alias("long"), F.size(F.array_distinct(t)).alias("kinds"), F.array_join(F.slice(t, 1, 3), " ").alias("head"))


def fn_map(spark, d):
    held = doc_facts(spark, d).groupBy("source").agg(F.count("*").alias("n"))
    return held.select("source", F.create_map(F.lit("n"), F.col("n"))["n"].alias("n"))


def fn_json(spark, d):
    return load(spark, d, "events").select("event_id", F.from_json("props", "k BIGINT")["k"].alias("k"))


def sql_recursive_reach(spark, d):
    """Hosts within three steps of host 1, in SQL."""
    P.planted_edges(spark, d).createOrReplaceTempView("planted_edges")
    return spark.sql(
        "WITH RECURSIVE reach(node, dist) AS (SELECT CAST(1 AS BIGINT), 0 UNION ALL SELECT e.dst, r.dist + 1 FROM reach r JOIN planted_edges e ON r.node = e.src WHERE r.dist < 2) SELECT node, MIN(dist) AS dist FROM reach GROUP BY node"
    )


def sql_surface(spark, d):
    """The registered functions and views from SQL."""
    register(spark)
    P.web_pages(spark, d).createOrReplaceTempView("web_pages")
    return spark.sql("SELECT domain_of(host) AS domain, COUNT(*) AS pages FROM web_pages GROUP BY ALL")


def udtf_links(spark, d):
    """A table function of a page's links, used with LATERAL."""
    import re

    from pyspark.sql.functions import udtf

    class PageLinks:
        def eval(self, html: str):
            for href in re.findall(HREF, html or ""):
                yield (href,)

    spark.udtf.register("page_hrefs", udtf(PageLinks, returnType="href: string"))
    load(spark, d, "pages").createOrReplaceTempView("pages")
    return spark.sql("SELECT p.page_id, COUNT(*) AS links FROM pages p, LATERAL page_hrefs(p.html) GROUP BY p.page_id")


def scans(spark, d):
    """Rows of every table."""
    out = None
    for name in TABLES:
        part = load(spark, d, name).agg(F.count("*").alias("n")).select(F.lit(name).alias("name"), "n")
        out = part if out is None else out.unionByName(part)
    return out


QUERIES = {f.__name__: f for f in (
    join_broadcast_terms, udaf_f_measure, filter_project, join_edges_state, join_semi, join_anti, join_outer, join_range, join_asof, join_interval, agg_distinct, agg_approx, agg_rollup, agg_cube, agg_grouping_sets, agg_pivot, win_rank, win_lead_links, win_running,
    topk_spam_hosts, set_union, set_intersect, set_except, fn_string, fn_date, fn_math, fn_array, fn_map, fn_json, sql_recursive_reach, sql_surface, udtf_links, scans,
)}
