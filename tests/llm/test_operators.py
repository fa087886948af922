"""Each operator against a brute-force version, and on nulls, empty texts, repeats, empty tables and clashing columns."""

import hashlib
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from hostgraph.llm import bpe, decontaminate, hmm, packing, parity, quality, queries, rules, suffixes, tokencount, warc

SCHEMA = "doc_id long, text string, lang string, size int, key int, a int, z string, node int"


def frame(spark, rows, start=0):
    """Rows (doc_id, text) with extra columns whose names the operators use themselves."""
    return spark.createDataFrame([(i, t, "en", 1, 2, 3, "x", 4) for i, t in rows], SCHEMA)


def edge_rows():
    rnd = random.Random(3)
    words = [f"w{k}" for k in range(60)]
    rows = [(0, None), (1, ""), (2, " \n\t"), (3, "one"), (4, "One two"), (5, "é " * 30), (6, "z" * 900)]
    base = [" ".join(rnd.choice(words) for _ in range(rnd.choice([12, 40, 160]))) for _ in range(12)]
    for k in range(60):
        text = rnd.choice(base).split(" ")
        for _ in range(rnd.choice([0, 0, 1, 2, 6])):
            text[rnd.randrange(len(text))] = rnd.choice(words)
        rows.append((10 + k, " ".join(text)))
    return [*rows, rows[20], rows[20]]


def by_id(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


@pytest.mark.parametrize("coded", [1000, 20])
def test_hidden_markov_scores_are_exact_likelihoods(spark, coded):
    rows = edge_rows()
    docs = frame(spark, rows)
    trained, encoded = hmm.train(hmm.prepared(docs, "doc_id", "text", 10), states=3, iterations=4, coded=coded, stay=0.9)
    assert trained.history == sorted(trained.history)
    got = {}
    for r in hmm.score(trained, encoded).collect():
        got.setdefault(r.doc_id, r)
    lex, model = trained.lexicon, trained.model
    count = Counter()
    for i, t in rows:
        if zlib.crc32(str(i).encode()) % 10:
            count.update([*(t or "").encode().lower().split(), "end"])
    n, v = sum(count.values()), len(count)
    for i, t in dict(rows).items():
        tokens = [*(t or "").encode().lower().split(), "end"]
        r = got[i]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(tokens), sum(count[w] > 0 for w in tokens), n)
        assert r.held_out == (zlib.crc32(str(i).encode()) % 10 == 0)
        assert r.base_score == pytest.approx(sum(np.log10((count[w] + 0.1) / (n + 0.1 * (v + 1))) for w in tokens))
        alpha, total = model.start, 0.0
        for k, w in enumerate(tokens):
            code = 0 if w == "end" else lex.codes.get(w) or lex.first_class + hmm.class_of(w)
            alpha = (alpha if k == 0 else alpha @ model.move) * model.emit[code]
            if code >= lex.first_class:
                c, held, kinds = count[w], lex.count[code], lex.class_words[code - lex.first_class]
                alpha = alpha * ((c - lex.discount) / held if c else lex.discount * kinds / held if held else 1.0)
            total += np.log10(alpha.sum())
            alpha = alpha / alpha.sum()
        assert r.score == pytest.approx(total, rel=1e-9)
    assert model.emit.shape == (lex.first_class + hmm.CLASSES, 3) and np.allclose(model.emit.sum(0), 1)
    assert (lex.class_words > 0).sum() > (5 if coded == 20 else 0)
    assert hmm.score_texts(docs.limit(0)).count() == 0


def brute_repeats(texts, width):
    raw = [(t or "").encode() for t in texts]
    seen = Counter(b[i : i + width] for b in raw for i in range(len(b) - width + 1))
    out = []
    for b in raw:
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - width + 1):
            if seen[b[i : i + width]] > 1:
                gone[i : i + width] = True
        rest = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        spans = sum(bool(g) and not (k and gone[k - 1]) for k, g in enumerate(gone))
        out.append((len(b), int(gone.sum()), spans, hashlib.sha256(rest).hexdigest()))
    return out


@pytest.mark.parametrize("width", [40, 101])
def test_repeated_strings(spark, width):
    rows = edge_rows()
    got = by_id(suffixes.remove_repeats(frame(spark, rows), width=width))
    expected = sorted(((i, *r) for (i, _), r in zip(rows, brute_repeats([t for _, t in rows], width), strict=True)), key=str)
    assert got == expected
    assert suffixes.remove_repeats(frame(spark, rows).limit(0)).count() == 0


@pytest.mark.parametrize(("passage", "width"), [(20, 40), (33, 101)])
def test_shared_passages_and_longer_strings(spark, passage, width):
    rows = edge_rows()
    got = by_id(suffixes.remove_repeats(frame(spark, rows), width=width, passage=passage))
    texts = [t for _, t in rows]
    expected = [(i, *r, short[1]) for (i, _), r, short in zip(rows, brute_repeats(texts, width), brute_repeats(texts, passage), strict=True)]
    assert got == sorted(expected, key=str)
    assert suffixes.remove_repeats(frame(spark, rows).limit(0), width=width, passage=passage).count() == 0
    with pytest.raises(ValueError, match="less than"):
        suffixes.remove_repeats(frame(spark, rows), width=40, passage=40)


@pytest.mark.parametrize("passage", [None, 30])
def test_long_text_is_searched_in_parts(spark, passage):
    rnd = random.Random(1)
    part = "".join(rnd.choice("abcdef") for _ in range(600))
    text = "".join(rnd.choice("abcdef ") for _ in range(5000))
    rows = [(1, text + part + text[:900] + part), (None, part[:200]), (3, "z" * 4000), (None, None), (3, text[4000:])]
    data = np.frombuffer(rows[0][1].encode(), np.uint8)
    whole = list(suffixes.chunks(np.array([0, len(data)]), 100, 1000))
    assert len(whole) > 2 and whole[0][1] == 0 and whole[-1][2] == len(data)
    assert all(b[1] == a[2] - 99 for a, b in zip(whole, whole[1:], strict=False))
    got = by_id(suffixes.remove_repeats(frame(spark, rows), width=100, passage=passage, step=1000))
    expected = [(i, *r, *([s[1]] if passage else [])) for (i, _), r, s in zip(rows, brute_repeats([t for _, t in rows], 100), brute_repeats([t for _, t in rows], passage or 100), strict=True)]
    assert got == sorted(expected, key=str)


def test_contamination(spark):
    rows, items = edge_rows(), [(1, edge_rows()[15][1]), (2, "One, TWO"), (3, None), (4, ""), (None, "w1 w2"), (10, edge_rows()[15][1])]
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    got = by_id(decontaminate.digest(decontaminate.find_contamination(frame(spark, rows), benchmark)))
    windows = defaultdict(set)
    for item, text in items:
        w = decontaminate.plain_words(text)
        if item is not None and w:
            for k in range(max(1, len(w) - 9)):
                windows[tuple(w[k : k + 10])].add(str(item))
    expected = []
    for i, t in rows:
        w, hit, found = decontaminate.plain_words(t), set(), set()
        for size in {len(x) for x in windows}:
            for k in range(len(w) - size + 1):
                if (x := tuple(w[k : k + size])) in windows:
                    hit |= set(range(k, k + size))
                    found |= windows[x]
        expected.append((i, len(w), len(hit), len(found), decontaminate.items_digest(list(found)), bool(hit)))
    assert got == sorted(expected, key=str)
    parts = decontaminate.find_contamination(frame(spark, rows), benchmark, pattern_bytes=10)
    assert by_id(decontaminate.digest(parts)) == got
    assert decontaminate.find_contamination(frame(spark, rows), benchmark.limit(0)).where(F.size("hits") > 0).count() == 0
    assert decontaminate.drop_contaminated(frame(spark, rows), benchmark).columns == frame(spark, rows).columns


def test_token_counts_and_splices(spark):
    path = bpe.tokenizer_path(queries.VOCABULARY)
    library = bpe.encoder(path).library
    rows = [*edge_rows(), (100, "a b <|endoftext|> c"), (101, "word 'tis  it's\n\n x " * 9000), (102, "y" * 70000)]
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in tokencount.count_tokens(frame(spark, rows), path).collect()}
    for i, t in rows:
        n = len(library.encode(t or "", add_special_tokens=False).ids)
        assert got[i] == (len((t or "").encode()), n, n > 1024)
    rnd = random.Random(2)
    for k in range(60):
        text = "".join(rnd.choice("ab'st rel vm d1 2\n\t\r!?'' é中 　") for _ in range(rnd.randint(0, 900))).replace(" " if k % 3 == 0 else "\0", "") + ("<|endoftext|> x" if k % 4 == 0 else "")
        assert tokencount.spliced_count(text, path, 64, 8) == len(library.encode(text, add_special_tokens=False).ids)


def test_packing_is_lossless_and_tight(spark):
    path = bpe.tokenizer_path(queries.VOCABULARY)
    library = bpe.encoder(path).library
    rows = [*edge_rows(), (200, "many words here " * 1500)]
    got = packing.pack(frame(spark, rows), path, capacity=256).collect()
    ids = {i: [*library.encode(t or "", add_special_tokens=False).ids, 2] for i, t in rows}
    bins, whole = defaultdict(list), Counter()
    for r in got:
        assert r.ids_crc32 == zlib.crc32(np.array(ids[r.doc_id][r.start : r.start + r.length], "<u4").tobytes())
        bins[r.sequence_id].append((r.offset, r.length))
        whole[r.doc_id] += r.length
    assert all(whole[i] == len(ids[i]) * sum(j == i for j, _ in rows) for i in whole) and len(whole) == len(ids)
    for parts in bins.values():
        parts.sort()
        assert [o for o, _ in parts] == list(np.cumsum([0, *(n for _, n in parts)]))[:-1] and sum(n for _, n in parts) <= 256
    assert len(bins) <= -(-sum(whole.values()) // 256) + 1
    made = packing.sequences(packing.pack(frame(spark, rows), path, capacity=256, with_ids=True)).first()
    assert len(made.ids) == 4 * made.cumulative[-1]
    assert packing.pack(frame(spark, rows).limit(0), path).count() == 0


def test_quality_forest_learns(spark):
    rnd = np.random.default_rng(5)
    x = rnd.normal(size=(3000, 21))
    y = ((x[:, 0] > 0.3) ^ (x[:, 3] > 0)).astype(float)
    forest = quality.fit_forest(x[:2000], y[:2000])
    assert ((forest.score(x[2000:]) > 0.5) == y[2000:]).mean() > 0.9
    rows = edge_rows()
    labels = spark.createDataFrame([(i, int(i % 2), 0) for i, _ in rows], "doc_id long, quality int, toxic int")
    got = quality.score_quality(frame(spark, rows), quality.fit_classifier(frame(spark, rows), labels)).collect()
    assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)
    none = quality.fit_classifier(frame(spark, rows).limit(0), labels)
    assert quality.score_quality(frame(spark, rows), none).count() == len(rows)


def test_quality_on_held_out_labels(spark):
    from hostgraph.llm.common import table

    d = "/root/testdata/sf0.01"
    joined = queries.op7_quality_classifier(spark, d).join(table(spark, d, "labels"), "doc_id").where("held_out").toPandas()
    order = joined.sort_values("score")
    good, bad = order[order.quality == 1], order[order.quality == 0]
    auc = np.mean([(good.score > s).mean() for s in bad.score])
    assert auc > 0.9


def test_archive_round_trip(spark):
    big = "é" * 600
    rows = [(1, "http://a/1", big), (2, "http://a/2", big), (3, None, big), (4, "http://b", "small"), (5, "http://b", "small"), (6, "u", None), (7, "u\r\nX: y", ""), (3, "http://again", big)]
    pages = spark.createDataFrame([(*r, 1, 2) for r in rows], "page_id long, url string, html string, payload int, sha1 int")
    got = warc.round_trip(pages).collect()
    assert len(got) == len(rows)
    for r in got:
        assert r.record_type == ("revisit" if r.page_id in (1, 2) else "response") and r.refers_to == (3 if r.page_id in (1, 2) else None)
        payload = dict((i, h) for i, _, h in rows)[r.page_id] or ""
        assert bytes(r.payload) == payload.encode() and r.payload_digest == hashlib.sha1(payload.encode()).hexdigest() and r.payload_bytes == len(payload.encode())
        assert r.header.startswith("WARC/1.1\r\nWARC-Type: ") and r.header.endswith("\r\n\r\n")
    assert warc.round_trip(pages.limit(0)).count() == 0


@pytest.mark.parametrize("kind", ["long", "string"])
def test_archive_of_rows_without_ids(spark, kind):
    big, name = "x" * 1500, (lambda i: i) if kind == "long" else lambda i: None if i is None else str(i)
    rows = [(name(i), None, h) for i, h in [(None, big), (4, big), (7, big), (None, None), (None, "y" * 1200), (None, "y" * 1200), (None, big)]]
    got = warc.round_trip(spark.createDataFrame(rows, f"page_id {kind}, url string, html string")).collect()
    found = Counter((r.page_id, r.record_type, r.refers_to, len(r.payload)) for r in got)
    expected = {(None, "revisit", 7, 1500): 2, (4, "revisit", 7, 1500): 1, (7, "response", None, 1500): 1, (None, "response", None, 0): 1, (None, "response", None, 1200): 2}
    assert found == {(name(a), b, name(c), d): n for (a, b, c, d), n in expected.items()}


def test_rows_without_ids_are_kept(spark):
    """Null ids, null texts and repeated rows: each operator gives every row back."""
    path = bpe.tokenizer_path(queries.VOCABULARY)
    text = " ".join(f"word{k % 40}" for k in range(120))
    rows = [(None, text), (None, text), (None, None), (1, text), (2, None), (2, ""), (None, "a b c")]
    docs = frame(spark, rows)
    ids = sorted(str(i) for i, _ in rows)
    labels = spark.createDataFrame([(None, 1, 0), (1, None, 0), (2, 0, 1)], "doc_id long, quality int, toxic int")
    results = [
        hmm.score_texts(docs), suffixes.remove_repeats(docs, width=60, passage=30), decontaminate.digest(decontaminate.find_contamination(docs, spark.createDataFrame([(1, "word1 word2")], "item_id long, text string"))),
        tokencount.count_tokens(docs, path), packing.pack(docs, path), quality.score_quality(docs, quality.fit_classifier(docs, labels)), parity.link_documents(docs), rules.QualityRules(docs).judge(docs),
    ]
    for got in results:
        assert sorted(str(r.doc_id) for r in got.collect()) == ids


def brute_links(rows, width, percent):
    sets = []
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.append((i, frozenset(tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))) if w else frozenset()))
    root = {i: i for i, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, s) in enumerate(sets):
        for j, r in sets[:k]:
            if s and r and 100 * len(s & r) >= percent * len(s | r):
                p, q = sorted((find(i), find(j)))
                root[q] = p
    return sorted(((i, len(s), find(i)) for i, s in sets), key=str)


@pytest.mark.parametrize(("width", "percent"), [(4, 85), (5, 80)])
def test_jaccard_components(spark, width, percent):
    rows = edge_rows()
    assert by_id(parity.link_documents(frame(spark, rows), width=width, percent=percent)) == brute_links(rows, width, percent)


def test_sketches_bound_the_difference():
    rnd = random.Random(4)
    for _ in range(30):
        a = np.unique(np.array([rnd.getrandbits(64) for _ in range(rnd.randint(8, 400))], np.uint64))
        b = np.unique(np.concatenate([a[rnd.randint(0, 3) :], np.array([rnd.getrandbits(64) for _ in range(rnd.randint(0, 5))], np.uint64)]))
        bands = parity.schemes(85).band(np.array([len(a), len(b)]))
        sketch = [np.frombuffer(parity.bit_sketches(x, np.array([0, len(x)]), 85, lower)[0], np.uint64) for x, lower in ((a, bands[0] <= bands[1]), (b, bands[1] <= bands[0]))]
        if abs(bands[0] - bands[1]) <= 1 and len(sketch[0]) == len(sketch[1]):
            assert np.bitwise_count(sketch[0] ^ sketch[1]).sum() <= len(np.setxor1d(a, b))


def brute_counts(text):
    w = [x for x in __import__("re").split(r"[\x20\x09-\x0D]+", text or "") if x]
    seen, dup = set(), 0
    for line in (text or "").split("\n"):
        if __import__("re").search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.add(line)
    grams = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
    covered = {k + j for k in range(len(w) - 4) if grams[tuple(w[k : k + 5])] > 1 for j in range(5)}
    n = len(w)
    return n, sum(map(len, w)), sum(c in "#*$%&|<>" for c in text or ""), dup, len(covered), n < 10 or 100 * len(covered) > 20 * n


def test_quality_rules(spark):
    rows = [*edge_rows(), (300, "a b\na b\n\n \nA b\r\na b"), (301, "p q r s t u " * 6), (302, "# $ %% é & <x> |")]
    got = rules.QualityRules(frame(spark, rows)).judge(frame(spark, rows)).collect()
    assert len(got) == len(rows)
    text = dict(rows)
    for r in got:
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == brute_counts(text[r.doc_id])
        assert not (r.base_failed and r.kept)
    empty = frame(spark, rows).limit(0)
    assert rules.QualityRules(empty).judge(empty).count() == 0


def brute_kneser_ney(texts, order=4):
    """Modified Kneser-Ney by dictionaries, over numbers of other texts: the probability of a byte after three others."""
    counts = [Counter() for _ in range(order + 1)]
    for t in texts:
        b = [10] * (order - 1) + list(t.encode()) + [10]
        counts[order].update({tuple(b[k : k + order]) for k in range(len(b) - order + 1)})
    counts[order] = Counter({g: c - 1 for g, c in counts[order].items() if c > 1})
    for k in range(order - 1, 0, -1):
        counts[k] = Counter(g[1:] for g in counts[k + 1])
    sums, discount = [Counter() for _ in range(order + 1)], {}
    left = [Counter() for _ in range(order + 1)]
    for k in range(1, order + 1):
        n = [sum(c == j for c in counts[k].values()) for j in (1, 2, 3, 4)]
        if min(n[:3]) == 0:
            discount[k] = [0, 0.5, 0.5, 0.5]
        else:
            y = n[0] / (n[0] + 2 * n[1])
            discount[k] = [0, *(min(j, max(0.05, j - (j + 1) * y * n[j] / n[j - 1])) for j in (1, 2, 3))]
        for g, c in counts[k].items():
            sums[k][g[:-1]] += c
            left[k][g[:-1]] += discount[k][min(c, 3)]

    def p(g):
        if not g:
            return 1 / 256
        k, h = len(g), g[:-1]
        if not sums[k][h]:
            return p(g[1:])
        c = counts[k][g]
        return (c - discount[k][min(c, 3)]) / sums[k][h] + left[k][h] / sums[k][h] * p(g[1:])

    return p


def toy_texts(seed=11, n=60):
    rnd = random.Random(seed)
    words = ["".join(rnd.choice("abcdeé") for _ in range(rnd.randint(1, 5))) for _ in range(30)]
    return [" ".join(rnd.choice(words) for _ in range(rnd.randint(1, 40))) for _ in range(n)]


@pytest.mark.parametrize("entries", [1 << 22, 60])
def test_perplexities_are_kneser_ney(spark, entries):
    texts = {"x": toy_texts(), "y": toy_texts(12, 25)}
    rows = [(k, t, name) for name, own in texts.items() for k, t in enumerate(own)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    fitted = rules.QualityRules(docs, entries=entries)
    assert (len(fitted.models) > 3) == (entries == 60)
    other = spark.createDataFrame([(1000, "ab zq\n\n cd", "x"), (1001, "", "y"), (1002, "one two " * 8, "new"), (1003, "\t", "x")], docs.schema)
    got = {(r.doc_id, r.lang): r for r in fitted.measured(docs.unionByName(other), ["doc_id"]).withColumnRenamed("kept_doc_id", "doc_id").collect()}
    models = {name: brute_kneser_ney(own) for name, own in texts.items()}
    more = [(1000, "ab zq cd", "x"), (1001, "", "y"), (1003, " ", "x")]
    for k, t, name in [*rows, *more]:
        b = [10, 10, 10, *t.encode(), 10]
        logs = [-np.log(models[name](tuple(b[i : i + 4]))) for i in range(len(b) - 3)]
        assert got[k, name].log_perplexity == pytest.approx(np.mean(logs), rel=1e-9)
    assert got[1002, "new"].log_perplexity is None
    seen = {r.doc_id: r for r in fitted.judge(docs.unionByName(other)).collect()}
    assert seen[1002].kept is False  # repeated windows
    for context in ((10, 10, 10), (97, 98, 99), (0, 0, 0), (32, 97, 98)):
        assert sum(models["x"]((*context, c)) for c in range(256)) == pytest.approx(1)


def test_bands_reject_on_both_sides(spark):
    rnd = random.Random(13)
    words = ["".join(rnd.choice("abcdefghijklmnop") for _ in range(rnd.randint(2, 9))) for _ in range(300)]
    usual = [" ".join(rnd.choice(words) for _ in range(32)) for _ in range(150)]
    high = "".join(chr(0x21 + rnd.randrange(90)) + (" " if k % 6 == 5 else "") for k in range(190))
    rows = [*enumerate(usual), (1000, high)]
    docs = spark.createDataFrame([(k, t, "en") for k, t in rows], "doc_id long, text string, lang string")
    fitted = rules.QualityRules(docs, below=4, above=4)
    got = {r.doc_id: r for r in fitted.judge(docs).collect()}
    assert not got[1000].kept and got[1000].log_perplexity > got[1000].upper and not got[1000].base_failed
    assert sum(got[k].kept for k in range(150)) >= 140
    narrow = {r.doc_id: r for r in rules.QualityRules(docs, below=1, above=1).judge(docs).collect()}
    assert any(r.log_perplexity < r.lower and not r.kept for r in narrow.values())
    value = sorted(round(r.log_perplexity, 3) for r in got.values() if not r.base_failed)
    middle = value[(len(value) - 1) // 2]
    spread = 1.4826 * sorted(abs(v - middle) for v in value)[(len(value) - 1) // 2]
    own = [r for r in got.values() if not r.base_failed]
    if len({int(np.floor(np.log2(len(t.encode()) + 1))) for _, t in rows}) == 1:
        assert all(r.lower == pytest.approx(middle - 4 * spread, abs=5e-3) for r in own)
    assert fitted.filter(docs).count() == sum(r.kept for r in got.values())
    assert fitted.filter(docs).columns == docs.columns
