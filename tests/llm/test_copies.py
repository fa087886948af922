"""Groups of exact copies in the quality rules."""

import random

from hostgraph.llm import common, parity, rules


def test_bands_ignore_copies(spark):
    rnd = random.Random(8)
    words = ["".join(rnd.choice("abcdefghijklmnop") for _ in range(rnd.randint(2, 9))) for _ in range(400)]
    texts = [" ".join(rnd.choice(words) for _ in range(rnd.randint(30, 36))) for _ in range(60)]
    rows = [*enumerate(texts), *((100 + k, texts[0]) for k in range(200))]
    docs = spark.createDataFrame([(i, t, "en") for i, t in rows], "doc_id long, text string, lang string")
    fitted = rules.QualityRules(docs)
    got = {r.doc_id: r for r in fitted.judge(docs).collect()}
    assert len(got) == len(rows)
    kept = sum(got[k].kept for k in range(1, 60))
    assert kept >= 55
    assert fitted.filter(docs).where("doc_id between 1 and 59").count() == kept


def test_one_row_of_each_component_stays(spark):
    rnd = random.Random(9)
    text = lambda: " ".join(rnd.choice("abcdefghijklmnopqrst") + str(rnd.randrange(50)) for _ in range(60))
    a, b, c, d, e = (text() for _ in range(5))
    rows = [
        (1, a, "x"), (2, a, "x"), (2, b, "x"),  # id 2: a copy of 1, and a text of its own
        (3, c, "x"), (3, c, "y"), (3, c, "x"), (3, c + " tail", "x"), (None, c, "x"),  # a kept id repeats
        (None, d, "x"), (None, d, "z"), (None, d + " more", "x"),  # no id at all
        (9, e, "x"), (4, e + " end", "x"), (5, None, "x"), (5, "", "x"), (None, " ", "x"),
    ]
    docs = spark.createDataFrame(rows, "doc_id long, text string, hash string").repartition(3)
    got = parity.one_of_each(docs, width=5, percent=80)
    assert got.columns == docs.columns
    found = [tuple(r) for r in got.collect()]
    assert all(r in rows for r in found)
    shingled = [(i, t) for i, t, _ in found if (t or "").split()]
    sets = lambda t: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)}
    root = [[r for r in rows if r[1] and r[1].strip() and len(sets(r[1]) & sets(one)) >= 0.8 * len(sets(r[1]) | sets(one))] for one in (a, b, c, d, e)]
    least = [min((i is None, i or 0) for i, _, _ in part) for part in root]
    assert sorted((i is None, i or 0) for i, _ in shingled) == sorted(least)
    assert all(sum((i, t) == (r[0], r[1]) for part in root for r in part) for i, t in shingled)
    assert (2, b) in shingled and (1, a) in shingled and (4, e + " end") in shingled
    assert sum(not (t or "").split() for _, t, _ in found) == 3
    assert parity.one_of_each(docs.limit(0), width=5, percent=80).count() == 0


def test_small_id_tables_are_broadcast_and_larger_ones_give_the_same_rows(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "a"), (2, "b"), (None, "c"), (2, "b")], "id long, text string")
    ids = common.stored(spark.createDataFrame([(2,), (7,)], "id long"))
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found = []
        for limit, kind in ((2, "BroadcastHashJoin"), (1, "SortMergeJoin")):
            monkeypatch.setattr(common, "BROADCAST_ROWS", limit)
            out = docs.join(common.bounded(ids), "id", "left_anti")
            assert kind in out._jdf.queryExecution().sparkPlan().toString()
            found.append(sorted(r.text for r in out.collect()))
        assert found == [["a", "c"]] * 2
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
