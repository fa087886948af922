"""Content of pages: parsing, and 24 features a page."""

from __future__ import annotations

import bz2
from collections.abc import Iterator
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"
LEVELS = (100, 200, 500, 1000)
#: Stop words of the four languages in the tables.
STOP_WORDS = tuple("a an and are as at be by for from he in is it of on or that the this to was with der die das und in den von zu mit auf le la les de des du et en un une que qui dans pour el los las una y del con por su es".split())


def words(column: Column) -> Column:
    return F.regexp_extract_all(F.lower(column), F.lit(WORD), F.lit(0))


def parse_pages(pages: DataFrame) -> DataFrame:
    """``page_id, title, visible, anchor_text, all_tokens``; visible text is without head, scripts, styles, comments and tags. All in expressions."""
    body = F.regexp_replace("html", r"(?s)<!--.*?-->", " ")
    body = F.regexp_replace(body, r"(?s)<script[^>]*>.*?</script>", " ")
    body = F.regexp_replace(body, r"(?s)<style[^>]*>.*?</style>", " ")
    no_head = F.regexp_replace(body, r"(?s)<head[^>]*>.*?</head>", " ")
    return pages.select(
        "page_id",
        F.regexp_extract("html", r"(?s)<title>(.*?)</title>", 1).alias("title"),
        F.trim(F.regexp_replace(F.regexp_replace(no_head, r"<[^>]*>", " "), r"[ \n\r\t]+", " ")).alias("visible"),
        F.array_join(F.regexp_extract_all(no_head, F.lit(r"(?s)<a\s[^>]*>(.*?)</a>"), F.lit(1)), " ").alias("anchor_text"),
        F.size(F.regexp_extract_all(F.lower("html"), F.lit(WORD), F.lit(0))).alias("all_tokens"),
    )


class Visible(HTMLParser):
    """Title, visible and anchor text by a real parser."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.hidden, self.inside, self.title, self.text, self.anchor = 0, [], [], [], []

    def handle_starttag(self, tag, attrs):
        self.inside.append(tag)

    def handle_endtag(self, tag):
        while self.inside and self.inside.pop() != tag:
            pass

    def handle_data(self, data):
        if "title" in self.inside:
            self.title.append(data)
        elif not {"script", "style", "head"} & set(self.inside):
            self.text.append(data)
            if "a" in self.inside:
                self.anchor.append(data)


def parse_pages_strict(pages: DataFrame) -> DataFrame:
    """The same columns by an HTML parser, entities decoded, in Arrow batches."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import regex

        for frame in frames:
            out = []
            for page, html in zip(frame["page_id"], frame["html"], strict=True):
                parser = Visible()
                parser.feed(html or "")
                parser.close()
                out.append((page, "".join(parser.title), " ".join(" ".join(parser.text).split()), " ".join(parser.anchor), len(regex.findall(WORD, (html or "").lower()))))
            yield pd.DataFrame(out, columns=["page_id", "title", "visible", "anchor_text", "all_tokens"])

    return pages.select("page_id", "html").mapInPandas(run, "page_id long, title string, visible string, anchor_text string, all_tokens int")


def word_counts(parsed: DataFrame) -> DataFrame:
    """Words of the page and of its title, and their mean length."""
    w = words(F.col("visible"))
    return parsed.select("page_id", w.alias("w"), F.size(words(F.col("title"))).alias("title_words")).select(
        "page_id", F.size("w").alias("words"), "title_words", F.when(F.size("w") > 0, F.aggregate("w", F.lit(0), lambda a, x: a + F.length(x)) / F.size("w")).alias("avg_len")
    )


def fractions(parsed: DataFrame) -> DataFrame:
    """Anchor words over page words, and visible words over all tokens with tags and hidden text; NULL over nothing."""
    n = F.size(words(F.col("visible")))
    return parsed.select("page_id", F.when(n > 0, F.size(words(F.col("anchor_text"))) / n).alias("anchor_frac"), F.when(F.col("all_tokens") > 0, n / F.col("all_tokens")).alias("visible_frac"))


def compression_rate(parsed: DataFrame) -> DataFrame:
    """Compressed over raw bytes of the visible text; NULL for none. Spark has no such function, so an Arrow UDF."""

    def rates(text: pd.Series) -> pd.Series:
        return text.map(lambda x: len(bz2.compress(x.encode())) / len(x.encode()) if x else None)

    return parsed.select("page_id", F.pandas_udf(rates, "double")("visible").alias("bzip_rate"))


def popular_terms(terms: DataFrame, k: int = 1000, stop_words: tuple[str, ...] = STOP_WORDS) -> DataFrame:
    """``term, n, rank`` of the k most frequent terms without stop words, ties by term. k bounds the table."""
    n = terms.where(~F.col("term").isin(*stop_words)).groupBy("term").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "term").limit(k)
    return n.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("n"), "term")))


def term_precision_recall(tokens: DataFrame, terms: DataFrame, prefix: str, levels: tuple[int, ...] = LEVELS) -> DataFrame:
    """For each level k: the share of a page's words among the k most popular terms, and of those terms that the page has. One join serves all levels."""
    each = tokens.select("page_id", F.size("tokens").alias("total"), F.explode_outer("tokens").alias("term"))
    # ranks are found before anything is shuffled; all words without a rank are one row a page
    joined = each.join(F.broadcast(terms.select("term", "rank")), "term", "left").groupBy("page_id", "total", "rank").agg(F.count("*").alias("times"))
    own = joined.groupBy("page_id").agg(
        F.max("total").alias("total"),
        *(F.sum(F.when(F.col("rank") <= k, F.col("times")).otherwise(0)).alias(f"t{k}") for k in levels),
        *(F.count_if(F.col("rank") <= k).alias(f"d{k}") for k in levels),
    )
    size = terms.agg(*(F.count_if(F.col("rank") <= k).alias(f"s{k}") for k in levels))
    share = lambda a, b: F.when(F.col(b) > 0, F.round(F.col(a) / F.col(b), 6)).otherwise(F.lit(0.0))
    return own.join(F.broadcast(size)).select("page_id", *(share(f"t{k}", "total").alias(f"{prefix}p_{k}") for k in levels), *(share(f"d{k}", f"s{k}").alias(f"{prefix}r_{k}") for k in levels))


def trigram_stats(tokens: DataFrame) -> DataFrame:
    """``tri_likelihood``: minus the mean, over distinct word trigrams, of the log of their share of the page's trigrams; ``tri_entropy``: the entropy of those shares. Pages under three words have 0.

    A page's trigrams are sorted and counted inside its row, by 64-bit hashes, so nothing is shuffled.
    """
    n = F.size("tokens")
    grams = F.when(n >= 3, F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get("tokens", i), F.get("tokens", i + 1), F.get("tokens", i + 2)))).otherwise(F.array().cast("array<bigint>"))

    def closed(run, x):
        """The sums after the run before ``x`` has ended."""
        ends, size = (run["run"] > 0) & (run["last"] != x), run["run"]
        return F.when(ends, run["kinds"] + 1).otherwise(run["kinds"]), F.when(ends, run["logs"] + F.log(size)).otherwise(run["logs"]), F.when(ends, run["weighted"] + size * F.log(size)).otherwise(run["weighted"])

    def add(run, x):
        kinds, logs, weighted = closed(run, x)
        return F.struct(x.alias("last"), F.when(run["last"] == x, run["run"] + 1.0).otherwise(F.lit(1.0)).alias("run"), kinds.alias("kinds"), logs.alias("logs"), weighted.alias("weighted"))

    def last(run):
        size = run["run"]
        return F.when(size > 0, F.struct((run["kinds"] + 1).alias("kinds"), (run["logs"] + F.log(size)).alias("logs"), (run["weighted"] + size * F.log(size)).alias("weighted")))

    empty = F.struct(F.lit(0).cast("bigint").alias("last"), *(F.lit(0.0).alias(x) for x in ("run", "kinds", "logs", "weighted")))
    summed = tokens.select("page_id", (n - 2).alias("all"), F.aggregate(F.sort_array(grams), empty, add, last).alias("s"))
    has = F.col("s").isNotNull()
    return summed.select(
        "page_id",
        F.when(has, F.log("all") - F.col("s.logs") / F.col("s.kinds")).otherwise(F.lit(0.0)).alias("tri_likelihood"),
        F.when(has, F.log("all") - F.col("s.weighted") / F.col("all")).otherwise(F.lit(0.0)).alias("tri_entropy"),
    )


def content_vector(parsed: DataFrame, corpus: DataFrame, queries: DataFrame) -> DataFrame:
    """The 24 features a page."""
    tokens = parsed.select("page_id", words(F.col("visible")).alias("tokens"))
    held = word_counts(parsed)
    for part in (fractions(parsed), compression_rate(parsed), term_precision_recall(tokens, corpus, "c"), term_precision_recall(tokens, queries, "q"), trigram_stats(tokens)):
        held = held.join(part, "page_id")
    return held.select("page_id", *(F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(c) for c in held.columns if c != "page_id"))


def host_content(content: DataFrame, page_host: DataFrame, anchors: DataFrame) -> DataFrame:
    """96 columns a host: the home page's vector, the top page's, and mean and variance over its pages, in one group-by."""
    names = [c for c in content.columns if c != "page_id"]
    joined = content.join(page_host.select("page_id", "host_id"), "page_id").join(anchors.select("host_id", "home_page", "top_page"), "host_id")
    aggs = []
    for c in names:
        v = F.col(c)
        aggs += [F.max(F.when(F.col("page_id") == F.col("home_page"), v)).alias(f"home_{c}"), F.max(F.when(F.col("page_id") == F.col("top_page"), v)).alias(f"top_{c}"), F.avg(v).alias(f"mean_{c}"), F.var_pop(v).alias(f"var_{c}")]
    return joined.groupBy("host_id").agg(*aggs)


def host_features(link: DataFrame, content: DataFrame, groups: str = "both") -> DataFrame:
    """Link and content vectors of a host side by side; groups: both, link or content."""
    if groups == "link":
        return link
    return content if groups == "content" else link.join(content, "host_id")
