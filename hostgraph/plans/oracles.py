"""DuckDB SQL that checks the queries: views as common table expressions, then one statement a query."""

from __future__ import annotations

import re

from hostgraph.operators.content import LEVELS, STOP_WORDS

SPAM = "({0} * 2654435761) % 1000 < 125"
WORD = r"[\p{L}\p{N}]+"
HOST = r"regexp_extract(url, '^[a-z]+://([^/]+)', 1)"


def tokens(column: str) -> str:
    return f"regexp_extract_all(lower({column}), '{WORD}')"


#: Views by name; a view may use those before it.
VIEWS = {
    "order_pages": "SELECT o_orderkey AS page_id, o_custkey AS host_id FROM orders",
    "order_next": "SELECT l_orderkey AS src, lead(l_orderkey) OVER (PARTITION BY l_partkey ORDER BY l_shipdate, l_orderkey, l_linenumber) AS dst FROM lineitem",
    "order_links": "SELECT src, dst FROM order_next WHERE dst IS NOT NULL AND src <> dst",
    "host_edges": "SELECT s.host_id AS src, t.host_id AS dst, count(*) AS weight FROM order_links l JOIN order_pages s ON l.src = s.page_id JOIN order_pages t ON l.dst = t.page_id WHERE s.host_id <> t.host_id GROUP BY ALL",
    "lab": f"SELECT DISTINCT host_id, {SPAM.format('host_id')} AS is_spam FROM order_pages",
    "hosts": "SELECT host_id AS node FROM lab",
    "pred": "SELECT host_id, CAST((host_id * 97) % 1000 < CASE WHEN is_spam THEN 787 ELSE 57 END AS DOUBLE) AS p FROM lab",
    "edges": f"""SELECT src, dst, weight FROM host_edges WHERE (src * 40503 + dst * 7919) % 100 < CASE WHEN {SPAM.format('src')} AND {SPAM.format('dst')} THEN 100
        WHEN {SPAM.format('src')} THEN 10 WHEN {SPAM.format('dst')} THEN 2 ELSE 18 END""",
    "und": "SELECT least(src, dst) AS u, greatest(src, dst) AS v, CAST(sum(weight) AS BIGINT) AS weight FROM edges GROUP BY ALL",
    "sym": "SELECT u AS src, v AS dst, weight FROM und UNION ALL SELECT v, u, weight FROM und",
    "deg": "SELECT node, CAST(sum(i) AS BIGINT) AS in_degree, CAST(sum(o) AS BIGINT) AS out_degree FROM (SELECT src AS node, 0 AS i, 1 AS o FROM edges UNION ALL SELECT dst, 1, 0 FROM edges) GROUP BY node",
    "near_both": "SELECT DISTINCT src AS host_id, dst AS nbr FROM sym",
    "near_p": "SELECT p.host_id, coalesce(avg(q.p), any_value(p.p)) AS f, any_value(p.p) AS own FROM pred p LEFT JOIN near_both n USING (host_id) LEFT JOIN pred q ON q.host_id = n.nbr GROUP BY p.host_id",
    "scores": "SELECT host_id, round(f, 2) AS p, CAST(floor(host_id * 40503 / 16) % 10 AS INTEGER) AS fold FROM near_p",
    "clus": "SELECT host_id, CAST(floor(host_id / 20) AS BIGINT) * 2 + CASE WHEN is_spam AND host_id % 5 < 3 THEN 1 ELSE 0 END AS cluster_id FROM lab",
    "clus_mean": "SELECT cluster_id, avg(p) AS s, count(*) AS size FROM clus LEFT JOIN pred USING (host_id) GROUP BY cluster_id",
    "clus_ends": "SELECT a.cluster_id AS s, b.cluster_id AS t, weight FROM sym JOIN clus a ON src = a.host_id JOIN clus b ON dst = b.host_id",
    "clus_cut": "SELECT s AS cluster_id, CAST(sum(CASE WHEN s <> t THEN weight ELSE 0 END) AS BIGINT) AS leaving, CAST(sum(CASE WHEN s = t THEN weight ELSE 0 END) // 2 AS BIGINT) AS inside FROM clus_ends GROUP BY s",
    "href": r"""SELECT page_id, url, unnest(regexp_extract_all(html, '<a\s[^>]*href="([^"]*)"', 1)) AS href FROM pages""",
    "href_own": "SELECT page_id, url, href FROM href WHERE href LIKE '/%'",
    "web_links": "SELECT h.page_id AS src, o.dst FROM href_own h JOIN (SELECT href, min(page_id) AS dst FROM href_own GROUP BY href) o USING (href) WHERE page_id <> dst",
    "web_pages": f"SELECT page_id, {HOST} AS host, url FROM pages",
    "web_edges": "SELECT s.host AS src, t.host AS dst, count(*) AS weight FROM web_links l JOIN web_pages s ON l.src = s.page_id JOIN web_pages t ON l.dst = t.page_id WHERE s.host <> t.host GROUP BY ALL",
    "web_anchor": """SELECT host AS host_id, arg_min(page_id, (length(url), page_id)) AS home_page, arg_max(page_id, (coalesce(v, 0), -page_id)) AS top_page, count(*) AS n_pages
        FROM web_pages LEFT JOIN (SELECT dst AS page_id, count(DISTINCT src) AS v FROM web_links GROUP BY dst) USING (page_id) GROUP BY host""",
    "within": """SELECT page_id AS src, unnest([lead(page_id, 1) OVER w, lead(page_id, 2) OVER w]) AS dst FROM web_pages WINDOW w AS (PARTITION BY host ORDER BY page_id)""",
    "doc_lab": "SELECT doc_id AS host_id, quality = 0 AS is_spam FROM labels",
    "lines": "SELECT doc_id, unnest(list_distinct(string_split(text, chr(10)))) AS line FROM documents",
    "doc_links": "SELECT doc_id AS src, dst, count(*) AS weight FROM lines JOIN (SELECT line, min(doc_id) AS dst FROM lines WHERE length(line) > 30 GROUP BY line) USING (line) WHERE length(line) > 30 AND doc_id <> dst GROUP BY ALL",
    "doc_tokens": f"SELECT doc_id AS page_id, {tokens('text')} AS tokens FROM documents",
    "doc_each": "SELECT page_id, term, count(*) AS times FROM (SELECT page_id, unnest(tokens) AS term FROM doc_tokens) GROUP BY ALL",
    "query_words": f"SELECT unnest({tokens('text')}) AS term FROM conversations WHERE role = 'user'",
    "parsed": r"""SELECT page_id, title, trim(regexp_replace(regexp_replace(body, '<[^>]*>', ' ', 'g'), '[ \n\r\t]+', ' ', 'g')) AS visible,
        array_to_string(regexp_extract_all(body, '(?s)<a\s[^>]*>(.*?)</a>', 1), ' ') AS anchor_text, all_tokens FROM (SELECT page_id, regexp_extract(html, '(?s)<title>(.*?)</title>', 1) AS title,
        regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?s)<!--.*?-->', ' ', 'g'), '(?s)<script[^>]*>.*?</script>', ' ', 'g'), '(?s)<style[^>]*>.*?</style>', ' ', 'g'), '(?s)<head[^>]*>.*?</head>', ' ', 'g') AS body,
        CAST(len(regexp_extract_all(lower(html), '[\p{L}\p{N}]+')) AS INTEGER) AS all_tokens FROM pages)""",
    "page_words": f"SELECT page_id, {tokens('visible')} AS w, {tokens('title')} AS t, {tokens('anchor_text')} AS a, all_tokens FROM parsed",
}
STOPS = ", ".join(f"'{w}'" for w in STOP_WORDS)
for view, source in (("corpus_terms", "SELECT unnest(tokens) AS term FROM doc_tokens"), ("log_terms", "SELECT term FROM query_words")):
    VIEWS[view] = f"SELECT term, count(*) AS n, CAST(row_number() OVER (ORDER BY count(*) DESC, term) AS INTEGER) AS rank FROM ({source}) WHERE term NOT IN ({STOPS}) GROUP BY term QUALIFY rank <= 1000"


def rates(source: str, extra: str = "") -> str:
    """The rates of one-row matrices a, b, c, d in ``source``."""
    return f"""SELECT {extra}a, b, c, d, round(tpr, 6) AS tpr, round(fpr, 6) AS fpr, round(pr, 6) AS "precision", round(CASE WHEN tpr + pr > 0 THEN 2 * tpr * pr / (tpr + pr) ELSE 0 END, 6) AS f
        FROM (SELECT *, CASE WHEN c + d > 0 THEN d / (c + d) ELSE 0 END AS tpr, CASE WHEN a + b > 0 THEN b / (a + b) ELSE 0 END AS fpr, CASE WHEN b + d > 0 THEN d / (b + d) ELSE 0 END AS pr FROM ({source}))"""


def matrix(pred: str, cut: str = "0.5", labels: str = "lab", groups: str = "") -> str:
    by = f" GROUP BY {groups}" if groups else ""
    lead = f"{groups}, " if groups else ""
    return f"""SELECT {lead}count(*) FILTER (NOT is_spam AND p < {cut}) AS a, count(*) FILTER (NOT is_spam AND p >= {cut}) AS b, count(*) FILTER (is_spam AND p < {cut}) AS c,
        count(*) FILTER (is_spam AND p >= {cut}) AS d FROM ({pred}) JOIN {labels} USING (host_id){by}"""


def sweep(scores: str, groups: str = "", digits: int = 6) -> str:
    g, over = (f"{groups}, ", f"PARTITION BY {groups} ") if groups else ("", "")
    held = f"""SELECT {g}p AS threshold, CAST(sum(n) OVER ({over}) - sum(n) OVER ({over}ORDER BY p DESC) AS BIGINT) AS a, CAST(sum(n) OVER ({over}ORDER BY p DESC) AS BIGINT) AS b,
        CAST(sum(s) OVER ({over}) - sum(s) OVER ({over}ORDER BY p DESC) AS BIGINT) AS c, CAST(sum(s) OVER ({over}ORDER BY p DESC) AS BIGINT) AS d
        FROM (SELECT {g}p, count(*) FILTER (is_spam) AS s, count(*) FILTER (NOT is_spam) AS n FROM ({scores}) JOIN lab USING (host_id) GROUP BY ALL)"""
    return rates(held, f"{g}threshold, ").replace(", 6)", f", {digits})")


def walk(edges: str, restart: str, nodes: str, damping: float, rounds: int, digits: int = 6) -> tuple[dict[str, str], str]:
    """Views for each round of a walk, and the last one's name."""
    views = {
        "wr": f"SELECT node, v AS r FROM ({restart})",
        "we": f"SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS share FROM (SELECT DISTINCT src, dst FROM {edges})",
        "w0": "SELECT node, r AS v, r FROM wr",
    }
    for k in range(1, rounds + 1):
        views[f"m{k}"] = f"SELECT dst AS node, sum(v * share) AS moved FROM w{k - 1} JOIN we ON node = src GROUP BY dst"
        views[f"w{k}"] = f"SELECT node, {damping} * coalesce(moved, 0) + r * (1 - {damping} * (SELECT sum(moved) FROM m{k})) AS v, r FROM wr LEFT JOIN m{k} USING (node)"
    return views, f"w{rounds}"


UNIFORM = "SELECT node, 1.0 / count(*) OVER () AS v FROM {0}"
SEEDS = "SELECT node FROM hosts WHERE node % 3 = 0 AND node NOT IN (SELECT host_id FROM lab WHERE is_spam) ORDER BY (node * 40503) % 1000003, node LIMIT 200"
SEEDED = f"SELECT h.node, CASE WHEN s.node IS NULL THEN 0 ELSE 1.0 / count(s.node) OVER () END AS v FROM hosts h LEFT JOIN ({SEEDS}) s ON h.node = s.node"
RESTART = "SELECT h.node, CASE WHEN p >= 0.5 THEN p ELSE 0 END / sum(CASE WHEN p >= 0.5 THEN p ELSE 0 END) OVER () AS v FROM hosts h LEFT JOIN pred ON h.node = pred.host_id"


def with_views(sql: str, more: dict[str, str] | None = None) -> str:
    """The statement behind the views that it uses, in order."""
    views = {**VIEWS, **(more or {})}
    used: set[str] = set()

    def visit(text: str) -> None:
        for name in views:
            if name not in used and re.search(rf"\b{name}\b", text):
                used.add(name)
                visit(views[name])

    visit(sql)
    held = ", ".join(f"{name} AS ({views[name]})" for name in views if name in used)
    return f"WITH RECURSIVE {held} {sql}" if held else sql


def walked(edges: str, restart: str, nodes: str, damping: float, rounds: int) -> str:
    more, last = walk(edges, restart, nodes, damping, rounds)
    return with_views(f"SELECT node, round(v * (SELECT count(*) FROM {nodes}), 6) AS value FROM {last}", more)


def trace(edges: str, restart: str, nodes: str, damping: float, rounds: int) -> str:
    more, _ = walk(edges, restart, nodes, damping, rounds)
    return with_views(" UNION ALL ".join(f"SELECT {k} AS round, round(sum(abs(x.v - y.v)), 9) AS delta FROM w{k} x JOIN w{k - 1} y USING (node)" for k in range(1, rounds + 1)), more)


def two_walks(select: str) -> str:
    one, last = walk("edges", UNIFORM.format("hosts"), "hosts", 0.85, 5)
    two, _ = walk("edges", SEEDED, "hosts", 0.85, 5)
    other = {re.sub(r"\b([wm])(\d|r|e)\b", r"t\1\2", k): re.sub(r"\b([wm])(\d|r|e)\b", r"t\1\2", v) for k, v in two.items()}
    both = {"mass": f"SELECT a.node, a.v AS pr, b.v AS tr, (a.v - b.v) / a.v AS spam_mass, b.v / a.v AS non_spam_mass FROM {last} a JOIN t{last} b USING (node)"}
    return with_views(select, one | other | both)


def truncated() -> str:
    views = {"we": "SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS share FROM (SELECT DISTINCT src, dst FROM edges)", "c0": "SELECT node, 0.15 / count(*) OVER () AS v FROM hosts"}
    for k in range(1, 6):
        views[f"c{k}"] = f"SELECT h.node, 0.85 * coalesce(m, 0) AS v FROM hosts h LEFT JOIN (SELECT dst AS node, sum(v * share) AS m FROM c{k - 1} JOIN we ON node = src GROUP BY dst) USING (node)"
    total = lambda t: " + ".join(f"c{k}.v" for k in range(t + 1, 6)) or "0.0"
    joins = " ".join(f"JOIN c{k} USING (node)" for k in range(2, 6))
    cols = ", ".join(f"round(({total(t)}) * (SELECT count(*) FROM hosts), 6) AS t{t}" for t in (1, 2, 3, 4))
    return with_views(f"SELECT node, {cols} FROM c1 {joins}", views)


def reach(mode: str) -> dict[str, str]:
    near = {"within": "<=", "exact": "="}[mode]
    return {
        "e": "SELECT DISTINCT src, dst FROM edges WHERE src <> dst",
        "d1": "SELECT dst AS node, src AS via, 1 AS dist FROM e",
        "d2": "SELECT DISTINCT d1.node, e.src AS via, 2 AS dist FROM d1 JOIN e ON d1.via = e.dst WHERE d1.node <> e.src",
        "d3": "SELECT DISTINCT d2.node, e.src AS via, 3 AS dist FROM d2 JOIN e ON d2.via = e.dst WHERE d2.node <> e.src",
        "far": "SELECT node, via, min(dist) AS dist FROM (SELECT * FROM d1 UNION ALL SELECT * FROM d2 UNION ALL SELECT * FROM d3) GROUP BY ALL",
        "sup": f"SELECT node, count(*) FILTER (dist {near} 1) AS n1, count(*) FILTER (dist {near} 2) AS n2, count(*) FILTER (dist {near} 3) AS n3 FROM (SELECT src AS node FROM e UNION SELECT dst FROM e) LEFT JOIN far USING (node) GROUP BY node",
        "neck": "SELECT node, round(least(n1 + 1.0, (n2 + 1.0) / (n1 + 1.0), (n3 + 1.0) / (n2 + 1.0)), 6) AS bottleneck FROM sup",
    }


def bottleneck_by_distance() -> str:
    views = {name: text for name, text in reach("within").items() if name in ("e", "d1", "d2", "d3")} | {"d4": "SELECT DISTINCT d3.node, e.src AS via, 4 AS dist FROM d3 JOIN e ON d3.via = e.dst WHERE d3.node <> e.src"}
    views["far"] = "SELECT node, via, min(dist) AS dist FROM (SELECT * FROM d1 UNION ALL SELECT * FROM d2 UNION ALL SELECT * FROM d3 UNION ALL SELECT * FROM d4) GROUP BY ALL"
    parts = []
    for mode, near in (("within", "<="), ("exact", "=")):
        sizes = ", ".join(f"count(*) FILTER (dist {near} {k}) AS n{k}" for k in (1, 2, 3, 4))
        views[f"sup_{mode}"] = f"SELECT node, {sizes} FROM (SELECT src AS node FROM e UNION SELECT dst FROM e) LEFT JOIN far USING (node) GROUP BY node"
        for d in (2, 3, 4):
            growth = ", ".join(["n1 + 1.0", *(f"(n{k} + 1.0) / (n{k - 1} + 1.0)" for k in range(2, d + 1))])
            source = f"SELECT is_spam, round(least({growth}), 6) AS b FROM sup_{mode} JOIN lab ON node = host_id"
            parts.append(f"SELECT '{mode}' AS mode, {d} AS d, * FROM ({histogram(source, 'b', 0, 11, 22)})")
    return with_views(" UNION ALL ".join(parts), views)


def information_gain() -> str:
    near = "SELECT host_id, coalesce(avg(q.p), any_value(p.p)) AS f FROM pred p LEFT JOIN near_both n USING (host_id) LEFT JOIN pred q ON q.host_id = n.nbr GROUP BY host_id"
    views = {
        "gain_rows": f"SELECT is_spam, CAST(coalesce(in_degree, 0) AS DOUBLE) AS in_degree, CAST(coalesce(out_degree, 0) AS DOUBLE) AS out_degree, f FROM lab JOIN ({near}) USING (host_id) LEFT JOIN deg ON node = host_id",
        "gain_long": " UNION ALL ".join(f"SELECT is_spam, '{c}' AS feature, {c} AS x FROM gain_rows" for c in ("in_degree", "out_degree", "f")),
        "gain_ends": "SELECT feature, min(x) AS low, max(x) AS high FROM gain_long GROUP BY feature",
        "gain_cells": "SELECT feature, CASE WHEN high > low THEN least(floor((x - low) / (high - low) * 16), 15) ELSE 0 END AS bin, count(*) FILTER (is_spam) AS s, count(*) AS n FROM gain_long JOIN gain_ends USING (feature) GROUP BY ALL",
    }
    bits = lambda s, n: f"CASE WHEN {s} > 0 AND {s} < {n} THEN -({s} / {n}) * log2({s} / {n}) - (({n} - {s}) / {n}) * log2(({n} - {s}) / {n}) ELSE 0.0 END"
    whole = f"SELECT feature, sum(s) AS ts, sum(n) AS tn, sum(n * ({bits('s', 'n')})) AS rest FROM gain_cells GROUP BY feature"
    return with_views(f"SELECT feature, round({bits('ts', 'tn')} - rest / tn, 6) AS gain FROM ({whole})", views)


def bitmask() -> str:
    x1 = "((node + 1) * 40503 + (copy + 1) * 7919 + (((node + 11) * (copy + 13) * 30011) % 65521) * 257) % 1073741824"
    views = {
        "mx": f"SELECT node, copy, {x1} AS x FROM hosts, (SELECT unnest(range(0, 32)) AS copy)",
        "my": "SELECT node, copy, ((x % 32749) * 48271 + x // 32749) % 2147483647 AS x FROM mx",
        "b0": "SELECT node, copy, CASE WHEN x = 0 THEN 1073741824 ELSE x & -x END AS m FROM my",
        "e": "SELECT DISTINCT src, dst FROM edges",
    }
    for k in (1, 2, 3):
        views[f"b{k}"] = f"SELECT node, copy, m | coalesce(g, 0) AS m FROM b{k - 1} LEFT JOIN (SELECT dst AS node, copy, bit_or(m) AS g FROM b{k - 1} JOIN e ON node = src GROUP BY ALL) USING (node, copy)"
    cols = ", ".join(f"round(greatest(pow(2.0, avg(round(log2(~b{k}.m & (b{k}.m + 1))))) / 0.77351 - 1, 0), 6) AS n{k}" for k in (1, 2, 3))
    return with_views(f"SELECT b1.node, {cols} FROM b1 JOIN b2 USING (node, copy) JOIN b3 USING (node, copy) GROUP BY b1.node", views)


def bucket(value: str, low: float, high: float, bins: int) -> str:
    return f"CAST(CASE WHEN {value} < {low} THEN 0 WHEN {value} >= {high} THEN {bins + 1} ELSE floor(({value} - {low}) * {bins} / ({high} - {low})) + 1 END AS BIGINT)"


def histogram(source: str, value: str, low: float, high: float, bins: int, groups: str = "is_spam") -> str:
    return f"""SELECT {groups}, bin, n, round(n / sum(n) OVER (PARTITION BY {groups}), 6) AS share FROM (SELECT {groups}, {bucket(value, low, high, bins)} AS bin, count(*) AS n
        FROM ({source}) WHERE {value} IS NOT NULL GROUP BY ALL)"""


def precision_recall(terms: str, prefix: str) -> str:
    cols = ", ".join(f"CASE WHEN total > 0 THEN round(t{k} / total, 6) ELSE 0 END AS {prefix}p_{k}, round(d{k} / (SELECT count(*) FROM {terms} WHERE rank <= {k}), 6) AS {prefix}r_{k}" for k in LEVELS)
    sums = ", ".join(f"sum(CASE WHEN rank <= {k} THEN times ELSE 0 END) AS t{k}, count(*) FILTER (rank <= {k}) AS d{k}" for k in LEVELS)
    return f"SELECT page_id, {cols} FROM (SELECT page_id, any_value(len(tokens)) AS total, {sums} FROM doc_tokens LEFT JOIN doc_each USING (page_id) LEFT JOIN {terms} USING (term) GROUP BY page_id)"


TRIGRAMS = """WITH_G AS (SELECT page_id, g, count(*) AS n FROM (SELECT page_id, unnest(list_transform(range(1, len(tokens) - 1), lambda i: tokens[i] || ' ' || tokens[i + 1] || ' ' || tokens[i + 2])) AS g FROM doc_tokens WHERE len(tokens) >= 3) GROUP BY ALL)"""


def vote(low: float, high: float, where: str = "TRUE") -> str:
    verdict = f"CASE WHEN NOT ({where}) OR (s <= {low} AND s >= {high}) THEN NULL WHEN s <= {low} THEN 0.0 WHEN s >= {high} THEN 1.0 END"
    return f"SELECT host_id, CAST(coalesce({verdict}, p) AS DOUBLE) AS p FROM pred JOIN clus USING (host_id) JOIN clus_mean USING (cluster_id) LEFT JOIN clus_cut USING (cluster_id)"


def neighbor_mean(relation: str) -> str:
    near = {"in": "SELECT dst AS host_id, src AS nbr FROM edges", "out": "SELECT src AS host_id, dst AS nbr FROM edges", "both": "SELECT host_id, nbr FROM near_both"}[relation]
    return f"SELECT p.host_id, round(coalesce(avg(q.p), any_value(p.p)), 6) AS f FROM pred p LEFT JOIN ({near}) n USING (host_id) LEFT JOIN pred q ON q.host_id = n.nbr GROUP BY p.host_id"


COMPONENTS = {
    "ce": "SELECT src, dst FROM {0} UNION SELECT dst, src FROM {0}",
    "cr": "SELECT src AS node, src AS root FROM ce UNION SELECT ce.dst, cr.root FROM cr JOIN ce ON cr.node = ce.src WHERE cr.root < ce.dst",
    "comp": "SELECT node, min(root) AS component FROM cr GROUP BY node",
}


def on_components(source: str, sql: str) -> str:
    views = {"heavy": f"SELECT src, dst FROM {source} WHERE weight >= 2"} | {k: v.format("heavy") for k, v in COMPONENTS.items()}
    return with_views(sql, views)


FOLD = "CAST(floor(host_id * 40503 / 16) % 10 AS INTEGER)"


def f_by_fold(pred: str, name: str) -> str:
    """F of predictions flagged from 0.5 on, for each of ten folds."""
    n = {k: f"count(*) FILTER ({cond})" for k, cond in {"hit": "is_spam AND p >= 0.5", "wrong": "is_spam <> (p >= 0.5)"}.items()}
    return f"SELECT fold, CASE WHEN hit > 0 THEN 2 * hit / (2 * hit + wrong) ELSE 0 END AS {name} FROM (SELECT {FOLD} AS fold, {n['hit']} AS hit, {n['wrong']} AS wrong FROM ({pred}) JOIN lab USING (host_id) GROUP BY 1)"


def all_sql() -> dict[str, str]:
    v = with_views
    bfs_hosts = "SELECT host AS host_id, min(page_id) AS page_id FROM web_pages GROUP BY host"
    bfs = {"b0": f"SELECT page_id, host_id, 0 AS depth FROM ({bfs_hosts})"}
    for k in (1, 2, 3):
        step = f"SELECT DISTINCT w.dst AS page_id, b.host_id, {k} AS depth FROM b{k - 1} b JOIN within w ON b.page_id = w.src WHERE b.depth = {k - 1} AND w.dst IS NOT NULL AND w.dst NOT IN (SELECT page_id FROM b{k - 1})"
        bfs[f"b{k}"] = f"SELECT page_id, host_id, depth FROM (SELECT * FROM b{k - 1} UNION ALL {step}) QUALIFY row_number() OVER (PARTITION BY host_id ORDER BY depth, page_id) <= 5"
    mass_scores = "SELECT node AS host_id, CAST(floor(round(greatest(spam_mass, -1.0), 5) * 20) AS DOUBLE) AS p FROM mass"
    comp_clus = "SELECT node AS host_id, coalesce(component, node) AS cluster_id FROM hosts LEFT JOIN comp USING (node)"
    out = {
        "label_agreement": "SELECT doc_id AS host_id, quality = 0 AS is_spam FROM labels WHERE (quality = 0) = (toxic = 1)",
        "label_whitelist": v("SELECT DISTINCT host AS host_id, false AS is_spam FROM web_pages WHERE host LIKE '%.org' OR host LIKE '%.net'"),
        "label_census": v("SELECT count(*) AS hosts, count(is_spam) AS labelled, count(*) FILTER (is_spam) AS spam, round(count(*) FILTER (is_spam) / count(is_spam), 6) AS spam_share FROM documents LEFT JOIN doc_lab ON doc_id = host_id"),
        "trust_seeds": v(SEEDS),
        "bfs_summary": v("SELECT page_id, host_id, depth FROM b3", bfs),
        "anchor_pages": v("SELECT * FROM web_anchor"),
        "usable_hosts": v("SELECT host_id, home_page, top_page, n_pages FROM web_anchor WHERE home_page IN (SELECT page_id FROM b3) AND top_page IN (SELECT page_id FROM b3)", bfs),
        "page_links_owned": v("SELECT src, dst, count(*) AS links FROM web_links GROUP BY ALL"),
        "page_links_raw": v("SELECT page_id AS src, regexp_extract(url, '^([a-z]+://[^/]+)', 1) || href AS target_url FROM href_own"),
        "web_host_edges": v("SELECT * FROM web_edges"),
        "domain_edges": v(r"""SELECT a AS src, b AS dst, count(*) AS weight FROM (SELECT array_to_string(string_split(s.host, '.')[-2:], '.') AS a, array_to_string(string_split(t.host, '.')[-2:], '.') AS b
            FROM web_links l JOIN web_pages s ON l.src = s.page_id JOIN web_pages t ON l.dst = t.page_id) WHERE a <> b GROUP BY ALL"""),
        "host_edges": v("SELECT * FROM host_edges"),
        "planted_edges": v("SELECT * FROM edges"),
        "doc_links": v("SELECT * FROM doc_links"),
        "event_links": "SELECT ts, src, dst FROM (SELECT ts, lag(k) OVER w AS src, k AS dst FROM (SELECT *, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst",
        "host_edges_undirected": v("SELECT least(src, dst) AS u, greatest(src, dst) AS v, CAST(sum(weight) AS BIGINT) AS weight FROM host_edges GROUP BY ALL"),
        "host_edges_transposed": v("SELECT dst AS src, src AS dst, weight FROM host_edges"),
        "host_edges_pruned": v("SELECT * FROM edges WHERE weight >= 2"),
        "host_components": on_components("edges", "SELECT node, component FROM comp"),
        "component_mix": on_components("edges", """SELECT component, size, spam, normal, CASE WHEN spam > 0 AND normal > 0 THEN 'mixed' WHEN spam > 0 THEN 'spam' WHEN normal > 0 THEN 'normal' ELSE 'unlabelled' END AS purity,
            row_number() OVER (ORDER BY size DESC, component) = 1 AS is_largest FROM (SELECT component, count(*) AS size, count(*) FILTER (is_spam) AS spam, count(*) FILTER (NOT is_spam) AS normal FROM comp LEFT JOIN lab ON node = host_id GROUP BY component)"""),
        "degrees": v("SELECT * FROM deg"),
        "neighbor_degrees": v("""SELECT d.node, round(i.a, 6) AS in_nbr_in, round(i.b, 6) AS in_nbr_out, i.c AS in_nbr_out_sum, round(o.a, 6) AS out_nbr_in, round(o.b, 6) AS out_nbr_out FROM deg d
            LEFT JOIN (SELECT dst AS node, avg(in_degree) AS a, avg(out_degree) AS b, CAST(sum(out_degree) AS DOUBLE) AS c FROM edges JOIN deg ON src = node GROUP BY dst) i USING (node)
            LEFT JOIN (SELECT src AS node, avg(in_degree) AS a, avg(out_degree) AS b FROM edges JOIN deg ON dst = node GROUP BY src) o USING (node)"""),
        "reciprocity": v("SELECT a.src AS node, count(b.src) AS returned, round(count(b.src) / count(*), 6) AS returned_share FROM edges a LEFT JOIN edges b ON a.src = b.dst AND a.dst = b.src GROUP BY a.src"),
        "assortativity": v("SELECT d.node, " + ", ".join(f"round(any_value(d.{c}) / nullif(avg(n.{c}), 0), 6) AS assortativity_{k}" for k, c in (("in", "in_degree"), ("out", "out_degree"), ("total", "tot"))) + " FROM dd d JOIN near_both ON d.node = host_id JOIN dd n ON nbr = n.node GROUP BY d.node", {"dd": "SELECT *, in_degree + out_degree AS tot FROM deg"}),
        "pagerank_pages": walked("web_links", "SELECT page_id AS node, 1.0 / count(*) OVER () AS v FROM pages", "pages", 0.85, 5),
        "pagerank_hosts": walked("edges", UNIFORM.format("hosts"), "hosts", 0.85, 5),
        "trustrank": walked("edges", SEEDED, "hosts", 0.85, 5),
        "spam_mass": two_walks("SELECT node, round(spam_mass, 5) AS spam_mass, round(non_spam_mass, 5) AS non_spam_mass FROM mass"),
        "mass_classifier": two_walks(sweep(mass_scores)),
        "truncated_pagerank": truncated(),
        "pagerank_features": v("""SELECT node, round(x, 6) AS pagerank, round(ln(x), 6) AS log_pagerank, round(x / nullif(in_degree, 0), 6) AS by_in, round(x / nullif(out_degree, 0), 6) AS by_out, round(a, 6) AS nbr_avg, round(s, 6) AS nbr_std, round(m, 6) AS nbr_max,
            round(s / x, 6) AS std_by_value, round(a / x, 6) AS avg_by_value, round(ln(a), 6) AS log_nbr_avg, round(x / (SELECT max(in_degree + 1.0) FROM deg), 6) AS share_of_top FROM (SELECT *, in_degree + 1.0 AS x FROM deg)
            LEFT JOIN (SELECT dst AS node, avg(in_degree + 1.0) AS a, stddev_pop(in_degree + 1.0) AS s, max(in_degree + 1.0) AS m FROM edges JOIN deg ON src = node GROUP BY dst) USING (node)"""),
        "supporters_exact": v("SELECT * FROM sup", reach("within")),
        "supporters_ring": v("SELECT * FROM sup", reach("exact")),
        "supporters_bitmask": bitmask(),
        "bottleneck": v("SELECT * FROM neck", reach("within")),
        "bottleneck_hist": v(histogram("SELECT * FROM neck JOIN lab ON node = host_id", "bottleneck", 1, 11, 20), reach("within")),
        "bottleneck_by_distance": bottleneck_by_distance(),
        "convergence_trace": trace("sym", RESTART, "hosts", 0.3, 10),
        "information_gain": information_gain(),
        "tree_expr": v("SELECT count(*) AS hosts, count(*) AS equal FROM lab"),
        "parse_pages": v("SELECT page_id, title, visible, anchor_text, all_tokens FROM parsed"),
        "content_words": v("SELECT page_id, CAST(len(w) AS INTEGER) AS words, CAST(len(t) AS INTEGER) AS title_words, round(CASE WHEN len(w) > 0 THEN length(array_to_string(w, '')) / len(w) END, 6) AS avg_len FROM page_words"),
        "content_fractions": v("SELECT page_id, round(len(a) / nullif(len(w), 0), 6) AS anchor_frac, round(len(w) / nullif(all_tokens, 0), 6) AS visible_frac FROM page_words"),
        "popular_terms": v("SELECT term, n, rank FROM corpus_terms"),
        "query_terms": v("SELECT term, n, rank FROM log_terms"),
        "corpus_precision_recall": v(precision_recall("corpus_terms", "c")),
        "query_precision_recall": v(precision_recall("log_terms", "q")),
        "query_precision_hist": v(histogram(f"SELECT qp_500, is_spam FROM ({precision_recall('log_terms', 'q')}) JOIN doc_lab ON page_id = host_id", "qp_500", 0, 1.0, 20)),
        "trigram_stats": v("SELECT page_id, round(coalesce(ln(t) - l / k, 0), 6) AS tri_likelihood, round(coalesce(ln(t) - x / t, 0), 6) AS tri_entropy FROM doc_tokens LEFT JOIN (SELECT page_id, sum(n) AS t, count(*) AS k, sum(ln(n)) AS l, sum(n * ln(n)) AS x FROM grams GROUP BY page_id) USING (page_id)", {"grams": TRIGRAMS.removeprefix("WITH_G AS (").removesuffix(")")}),
        "host_content": v("SELECT host_id, " + ", ".join(f"max(CASE WHEN page_id = home_page THEN {c} END) AS home_{c}, max(CASE WHEN page_id = top_page THEN {c} END) AS top_{c}, round(avg({c}), 5) AS mean_{c}, round(var_pop({c}), 5) AS var_{c}" for c in ("words", "title_words", "anchor_frac")) + """ FROM (SELECT page_id, CAST(len(w) AS INTEGER) AS words,
            CAST(len(t) AS INTEGER) AS title_words, coalesce(len(a) / nullif(len(w), 0), 0) AS anchor_frac FROM page_words) JOIN web_pages USING (page_id) JOIN web_anchor ON host = host_id GROUP BY host_id"""),
        "cluster_spamicity": v("SELECT cluster_id, round(s, 6) AS spamicity, size FROM clus_mean"),
        "cluster_vote": v(vote(0.1, 0.6)),
        "cluster_majority": v(vote(0.5, 0.5)),
        "cluster_vote_min_size": v(vote(0.1, 0.6, "size >= 20")),
        "cluster_vote_max_cut": v(vote(0.1, 0.6, "coalesce(inside, 0) > 0 AND leaving / inside <= 30.0")),
        "cluster_cut": v("SELECT cluster_id, leaving, inside, round(leaving / inside, 6) AS relative_cut FROM clus_cut WHERE inside > 0"),
        "partition_quality": v("""SELECT "cut", inside, clusters, largest, round(balance, 6) AS balance FROM (SELECT CAST(sum(CASE WHEN a.cluster_id <> b.cluster_id THEN weight ELSE 0 END) AS BIGINT) AS "cut", CAST(sum(CASE WHEN a.cluster_id = b.cluster_id THEN weight ELSE 0 END) AS BIGINT) AS inside
            FROM edges JOIN clus a ON src = a.host_id JOIN clus b ON dst = b.host_id), (SELECT count(*) AS clusters, max(n) AS largest, max(n) / avg(n) AS balance FROM (SELECT count(*) AS n FROM clus GROUP BY cluster_id))"""),
        "partition_components": on_components("sym", comp_clus),
        "table_component_vote": on_components("sym", rates(matrix(f"SELECT host_id, CASE WHEN s <= 0.25 THEN 0 WHEN s >= 0.75 THEN 1 ELSE p END AS p FROM (SELECT host_id, p, avg(p) OVER (PARTITION BY cluster_id) AS s FROM pred JOIN ({comp_clus}) USING (host_id))"))),
        "neighbor_mean_in": v(neighbor_mean("in")),
        "neighbor_mean_out": v(neighbor_mean("out")),
        "neighbor_mean_both": v(neighbor_mean("both")),
        "confusion": v(matrix("SELECT * FROM pred")),
        "rates": v(rates(matrix("SELECT * FROM pred"))),
        "baseline_majority": v(rates(matrix("SELECT host_id, 0.0 AS p FROM lab"))),
        "cv_confusion": v("SELECT * REPLACE (round(a, 6) AS a, round(b, 6) AS b, round(c, 6) AS c, round(d, 6) AS d) FROM (" + rates("SELECT avg(a) AS a, avg(b) AS b, avg(c) AS c, avg(d) AS d FROM (" + matrix("SELECT *, CAST(floor(host_id * 40503 / 16) % 10 AS INTEGER) AS fold FROM pred", groups="fold") + ")") + ")"),
        "threshold_sweep": v(sweep("SELECT host_id, p FROM scores")),
        "learn_threshold": v(f"""SELECT test_fold AS fold, arg_max(threshold, (f, threshold)) AS "cut" FROM ({sweep("SELECT host_id, p, test_fold FROM scores JOIN (SELECT DISTINCT fold AS test_fold FROM scores) ON fold <> test_fold", "test_fold", 9)}) GROUP BY test_fold"""),
        "paired_fold_test": v(f"""SELECT round(avg(y - x), 6) AS mean_gain, count(*) AS folds, round(avg(y - x) / (stddev_samp(y - x) / sqrt(count(*))), 6) AS t
            FROM ({f_by_fold('SELECT host_id, p FROM pred', 'x')}) JOIN ({f_by_fold('SELECT host_id, round(f, 6) AS p FROM near_p', 'y')}) USING (fold)"""),
        "smoothing_passes": v(" UNION ALL ".join(f"SELECT '{name}' AS direction, 10 AS rounds, 10 AS edge_passes, 10 * (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {source} WHERE src <> dst)) AS edges_read, (SELECT count(DISTINCT node) FROM hosts) AS nodes, 16 * (SELECT count(DISTINCT node) FROM hosts) AS state_bytes" for name, source in (("forward", "edges"), ("backward", "edges"), ("both", "sym")))),
        "mcnemar": v("""SELECT x AS only_first, y AS only_second, round(CASE WHEN x + y > 0 THEN pow(greatest(abs(x - y) - 1, 0), 2) / (x + y) ELSE 0 END, 6) AS chi_square, CASE WHEN x + y > 0 THEN pow(greatest(abs(x - y) - 1, 0), 2) / (x + y) > 3.841 ELSE false END AS significant
            FROM (SELECT count(*) FILTER ((own >= 0.5) = is_spam AND (round(f, 6) >= 0.5) <> is_spam) AS x, count(*) FILTER ((own >= 0.5) <> is_spam AND (round(f, 6) >= 0.5) = is_spam) AS y FROM near_p JOIN lab USING (host_id))"""),
        "gain": v(f"SELECT round(n.f / b.f - 1, 6) AS f_gain, round(n.tpr - b.tpr, 6) AS tpr_delta, round(n.fpr - b.fpr, 6) AS fpr_delta FROM ({rates(matrix('SELECT * FROM pred'))}) b, ({rates(matrix('SELECT host_id, round(f, 6) AS p FROM near_p'))}) n"),
        "total_cost": v(f"SELECT CAST(r AS DOUBLE) AS r, a, b, c, d, CAST(r * c + b AS DOUBLE) AS cost FROM ({matrix('SELECT * FROM pred')}), (SELECT unnest([1, 10, 20, 30, 50]) AS r)"),
        "min_cost_decision": v(" UNION ALL ".join(f"({rates(matrix('SELECT host_id, round(f, 6) AS p FROM near_p', str(round(1 / (1 + r), 6))), f'CAST({r} AS DOUBLE) AS r, ')})" for r in (0.5, 1, 10, 20, 30, 50))),
        "dataset_census": v("SELECT * FROM (" + " UNION ALL ".join(f"SELECT '{name}' AS what, count(*) AS n FROM {source}" for name, source in (("pages", "pages"), ("page_links", "web_links"), ("web_hosts", "(SELECT DISTINCT host FROM web_pages)"), ("order_links", "order_links"), ("host_edges", "host_edges"), ("planted_edges", "edges"), ("hosts", "hosts"), ("doc_links", "doc_links"), ("documents", "documents"))) + ")"),
    }
    for side, at, far in (("in", "dst", "src"), ("out", "src", "dst")):
        out[f"spam_fraction_{side}"] = v(f"SELECT {at} AS host_id, round(count(*) FILTER (is_spam) / count(*), 6) AS fraction FROM edges JOIN lab ON {far} = host_id GROUP BY {at}")
    parts = " UNION ALL ".join(f"SELECT '{side}' AS side, * FROM (SELECT {at} AS host_id, round(count(*) FILTER (is_spam) / count(*), 6) AS fraction FROM edges JOIN lab ON {far} = host_id GROUP BY {at})" for side, at, far in (("in", "dst", "src"), ("out", "src", "dst")))
    out["spam_fraction_hist"] = v(histogram(f"SELECT side, fraction, is_spam FROM ({parts}) JOIN lab USING (host_id)", "fraction", 0, 1.0001, 10, "side, is_spam"))
    for name, edges in (("forward", "edges"), ("backward", "(SELECT dst AS src, src AS dst FROM edges)"), ("both", "sym")):
        out[f"propagate_{name}"] = walked(edges, RESTART, "hosts", 0.3, 10)
    alphas = []
    for alpha in (0.1, 0.2, 0.3):
        alphas.append(f"SELECT CAST({alpha} AS DOUBLE) AS alpha, node, value FROM ({walked('sym', RESTART, 'hosts', alpha, 3)})")
    out["alpha_sweep"] = " UNION ALL ".join(alphas)
    return out | relational_sql() | stream_sql()


def relational_sql() -> dict[str, str]:
    v = with_views
    events = "SELECT * FROM events"
    facts = "SELECT doc_id, source, lang, n_chars FROM documents"
    return {
        "filter_project": v("SELECT src, dst, CASE WHEN weight > 2 THEN 'heavy' ELSE 'light' END AS kind FROM edges WHERE weight >= 2"),
        "join_edges_state": v("SELECT dst, sum(p) AS mass FROM edges JOIN pred ON src = host_id GROUP BY dst"),
        "join_broadcast_terms": v("SELECT rank, count(*) AS n, count(DISTINCT page_id) AS pages FROM (SELECT page_id, unnest(tokens) AS term FROM doc_tokens) JOIN corpus_terms USING (term) GROUP BY rank"),
        "udaf_f_measure": v(f"SELECT fold, round(x, 6) AS f FROM ({f_by_fold('SELECT host_id, p FROM pred', 'x')})"),
        "join_semi": v("SELECT * FROM lab WHERE host_id IN (SELECT src FROM edges WHERE weight >= 2)"),
        "join_anti": v("SELECT * FROM lab WHERE host_id NOT IN (SELECT src FROM edges WHERE weight >= 2)"),
        "join_outer": v("SELECT source, count(*) AS hosts, count(is_spam) AS labelled FROM documents FULL JOIN doc_lab ON doc_id = host_id GROUP BY source"),
        "join_range": "SELECT low, count(*) AS n FROM (SELECT (c_custkey * 37) % 1000 / 1000 AS p FROM customer) JOIN (SELECT x / 10 AS low, (x + 1) / 10 AS high FROM (SELECT unnest(range(10)) AS x)) ON p >= low AND p < high GROUP BY low",
        "join_asof": """SELECT b.event_id, b.user_id, b.ts, c.ts AS click_ts FROM (SELECT * FROM events WHERE event_type = 'purchase') b ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'click') c ON b.user_id = c.user_id AND b.ts >= c.ts""",
        "join_interval": "SELECT b.event_id, count(*) AS clicks FROM events b JOIN events c ON b.user_id = c.user_id AND c.ts <= b.ts AND c.ts >= b.ts - INTERVAL 6 HOURS WHERE b.event_type = 'purchase' AND c.event_type = 'click' GROUP BY b.event_id",
        "agg_distinct": v("SELECT src, count(DISTINCT dst) AS targets, max(weight) AS heaviest FROM edges GROUP BY src"),
        "agg_rollup": f"SELECT source, lang, count(*) AS docs, CAST(sum(n_chars) AS BIGINT) AS chars FROM ({facts}) GROUP BY ROLLUP (source, lang)",
        "agg_cube": f"SELECT source, lang, count(*) AS docs FROM ({facts}) GROUP BY CUBE (source, lang)",
        "agg_grouping_sets": f"SELECT source, lang, count(*) AS docs FROM ({facts}) GROUP BY GROUPING SETS ((source), (lang), ())",
        "agg_pivot": "SELECT source, " + ", ".join(f"count(*) FILTER (lang = '{x}') AS {x}" for x in ("de", "en", "es", "fr")) + f" FROM ({facts}) GROUP BY source",
        "win_rank": f"""SELECT doc_id, CAST(row_number() OVER w AS INTEGER) AS nth, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense, CAST(ntile(4) OVER w AS INTEGER) AS quarter,
            round(percent_rank() OVER w, 6) AS percent, round(cume_dist() OVER w, 6) AS cume FROM ({facts}) WINDOW w AS (PARTITION BY lang ORDER BY n_chars DESC, doc_id)""",
        "win_lead_links": v("SELECT src, dst, count(*) AS n FROM order_links GROUP BY ALL"),
        "win_running": f"SELECT event_id, count(*) OVER w AS nth, min(event_id) OVER w AS least FROM ({events}) WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)",
        "topk_spam_hosts": v("SELECT dst AS host_id, count(*) AS n FROM edges JOIN pred ON src = host_id WHERE p >= 0.5 GROUP BY dst ORDER BY n DESC, dst LIMIT 10"),
        "set_union": v("SELECT host_id FROM doc_lab UNION SELECT doc_id FROM documents WHERE lang = 'en'"),
        "set_intersect": v("SELECT host_id FROM doc_lab INTERSECT SELECT doc_id FROM documents WHERE lang = 'en'"),
        "set_except": v("SELECT doc_id AS host_id FROM documents EXCEPT ALL SELECT host_id FROM doc_lab"),
        "fn_string": v("SELECT page_id, host, array_to_string(string_split(host, '.')[-1:], '.') AS tld, upper(host) AS upper, translate(host, '.-', '__') AS flat, CAST(length(url) AS INTEGER) AS size FROM web_pages"),
        "fn_date": "SELECT event_id, date_trunc('day', ts) AS day, CAST(hour(ts) AS INTEGER) AS hour, CAST(dayofyear(ts) AS INTEGER) AS nth FROM events",
        "fn_math": v("SELECT src, dst, round(ln(weight + 1), 6) AS ln, round(log2(weight + 1), 6) AS lg, round(sqrt(weight), 6) AS root, src % 7 AS rest FROM edges"),
        "fn_array": v("SELECT page_id, CAST(len(tokens) AS INTEGER) AS n, CAST(len(list_filter(tokens, lambda x: length(x) > 6)) AS INTEGER) AS long, CAST(len(list_distinct(tokens)) AS INTEGER) AS kinds, array_to_string(tokens[1:3], ' ') AS head FROM doc_tokens"),
        "fn_map": f"SELECT source, count(*) AS n FROM ({facts}) GROUP BY source",
        "fn_json": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
        "sql_recursive_reach": v("SELECT node, min(dist) AS dist FROM (SELECT 1 AS node, 0 AS dist UNION ALL SELECT dst, 1 FROM edges WHERE src = 1 UNION ALL SELECT b.dst, 2 FROM edges a JOIN edges b ON a.dst = b.src WHERE a.src = 1) GROUP BY node"),
        "sql_surface": v("SELECT array_to_string(string_split(host, '.')[-2:], '.') AS domain, count(*) AS pages FROM web_pages GROUP BY ALL"),
        "udtf_links": v("SELECT page_id, count(*) AS links FROM href GROUP BY page_id"),
        "scans": " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")),
    }


def stream_sql() -> dict[str, str]:
    links = "SELECT event_id, ts, user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst FROM events"
    return {
        "stream_tumbling": f"SELECT date_trunc('day', ts) AS start, count(dst) AS links FROM ({links}) GROUP BY ALL",
        "stream_sliding": f"SELECT start, count(dst) AS links FROM (SELECT dst, unnest([time_bucket(INTERVAL 6 HOURS, ts) - x * INTERVAL 6 HOURS for x in range(4)]) AS start FROM ({links})) GROUP BY start",
        "stream_session": f"""SELECT src, min(ts) AS start, max(ts) + INTERVAL 1 HOUR AS "end", count(*) AS links FROM (SELECT src, ts, sum(new) OVER (PARTITION BY src ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY src ORDER BY ts, event_id) + INTERVAL 1 HOUR
            OR lag(ts) OVER (PARTITION BY src ORDER BY ts, event_id) IS NULL THEN 1 ELSE 0 END AS new FROM ({links}))) GROUP BY src, s""",
        "stream_dedup": f"SELECT event_id, src, dst FROM ({links})",
        "stream_static_join": f"SELECT src, count(*) FILTER (dst % 8 = 0) AS spam, count(*) AS links FROM ({links}) WHERE dst BETWEEN 0 AND 99 GROUP BY src",
        "stream_edge_upkeep": f"SELECT src, dst, count(*) AS weight FROM ({links}) WHERE dst IS NOT NULL GROUP BY ALL",
        "stream_late_data": f"SELECT date_trunc('day', ts) AS start, count(dst) AS links, true AS late_seen FROM ({links}) GROUP BY ALL",
        "stream_scoring": f"SELECT src, count(dst) AS links, CASE WHEN count(dst) <= 100.5 THEN 0.0::DOUBLE ELSE 1.0::DOUBLE END AS p FROM ({links}) GROUP BY src",
        "stream_stream_join": "SELECT b.event_id, count(*) AS clicks FROM events b JOIN events c ON b.user_id = c.user_id AND b.ts >= c.ts AND b.ts <= c.ts + INTERVAL 6 HOURS WHERE b.event_type = 'purchase' AND c.event_type = 'click' GROUP BY b.event_id",
    }
