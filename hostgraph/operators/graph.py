"""Page links, host graphs and their components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.sources.tables import cut, deal

HREF = r'<a\s[^>]*href="([^"]*)"'


def page_links(pages: DataFrame, mode: str = "owned") -> DataFrame:
    """Links of pages (page_id, url, html). ``raw``: page to absolute target URL. ``owned``: a target path belongs to the least page that uses it, every other user links to that page."""
    href = pages.select("page_id", "url", F.explode(F.regexp_extract_all("html", F.lit(HREF), F.lit(1))).alias("href")).where("href LIKE '/%'")
    if mode == "raw":
        base = F.concat(F.parse_url("url", F.lit("PROTOCOL")), F.lit("://"), F.parse_url("url", F.lit("HOST")))
        return href.select(F.col("page_id").alias("src"), F.concat(base, "href").alias("target_url"))
    owner = href.groupBy("href").agg(F.min("page_id").alias("dst"))
    return href.select("page_id", "href").join(owner, "href").where("page_id <> dst").select(F.col("page_id").alias("src"), "dst")


def registered_domain(host) -> F.Column:
    return F.substring_index(host, ".", -2)


def host_edges(links: DataFrame, page_host: DataFrame, level: str = "host", keep_self: bool = False, parts: int | None = None) -> DataFrame:
    """Directed edges between the hosts (or registered domains) of linked pages, weighted by links; ``parts``: partitions of each shuffle, else as Spark likes."""
    key = registered_domain(F.col("host_id")) if level == "domain" else F.col("host_id")
    ends = page_host.select("page_id", key.alias("host_id"))
    left = deal(links, parts, "src").join(ends.select(F.col("page_id").alias("src"), F.col("host_id").alias("s")), "src")
    joined = deal(left, parts, "dst").join(ends.select(F.col("page_id").alias("dst"), F.col("host_id").alias("t")), "dst")
    if not keep_self:
        joined = joined.where("s <> t")
    return joined.groupBy(F.col("s").alias("src"), F.col("t").alias("dst")).agg(F.count("*").alias("weight"))


def undirected(edges: DataFrame) -> DataFrame:
    """u < v with the links of both directions added up."""
    return edges.where("src <> dst").groupBy(F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("v")).agg(F.sum("weight").alias("weight"))


def transpose(edges: DataFrame) -> DataFrame:
    return edges.withColumns({"src": F.col("dst"), "dst": F.col("src")})


def symmetric(edges: DataFrame) -> DataFrame:
    """Both directions of the undirected graph, each neighbour once."""
    both = undirected(edges)
    return both.select(F.col("u").alias("src"), F.col("v").alias("dst"), "weight").unionByName(both.select(F.col("v").alias("src"), F.col("u").alias("dst"), "weight"))


def prune(edges: DataFrame, min_weight: int) -> DataFrame:
    return edges.where(F.col("weight") >= min_weight)


def nodes(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()


def components(edges: DataFrame, vertices: DataFrame | None = None, max_rounds: int = 60) -> DataFrame:
    """``node, component`` (the least node that is reachable), by least labels over neighbours and pointer jumping, so that rounds grow with the logarithm of the diameter."""
    both = cut(edges.select("src", "dst").union(edges.select("dst", "src")).distinct())
    state = cut((vertices if vertices is not None else nodes(edges)).select("node", F.col("node").alias("component")))
    for _ in range(max_rounds):
        near = both.join(state, both["dst"] == state["node"]).groupBy("src").agg(F.min("component").alias("near"))
        low = state.join(near, state["node"] == near["src"], "left").select("node", F.col("component").alias("old"), F.least("component", F.coalesce("near", "component")).alias("component"))
        jump = low.select(F.col("node").alias("at"), F.col("component").alias("next"))
        new = cut(low.join(jump, low["component"] == jump["at"], "left").select("node", "old", F.least("component", F.coalesce("next", "component")).alias("component")))
        state = new.select("node", "component")
        if not new.where("old <> component").limit(1).count():
            break
    return state


def component_mix(comp: DataFrame, labels: DataFrame) -> DataFrame:
    """Size and class make-up of each component, and which is the largest."""
    n = comp.join(labels, comp["node"] == labels["host_id"], "left").groupBy("component").agg(
        F.count("*").alias("size"), F.count_if(F.col("is_spam")).alias("spam"), F.count_if(~F.col("is_spam")).alias("normal")
    )
    largest = n.agg(F.max_by("component", F.struct("size", -F.col("component"))).alias("largest"))
    purity = F.when((F.col("spam") > 0) & (F.col("normal") > 0), "mixed").when(F.col("spam") > 0, "spam").when(F.col("normal") > 0, "normal").otherwise("unlabelled")
    return n.join(F.broadcast(largest)).select("component", "size", "spam", "normal", purity.alias("purity"), (F.col("component") == F.col("largest")).alias("is_largest"))
