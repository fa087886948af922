"""The whole pipeline on a small corpus whose right result is known, stage by stage."""

import random

import corpus_pipeline
from hostgraph.llm import bpe

N = 150


def corpus():
    rnd = random.Random(21)
    words = ["".join(rnd.choice("abcdefghijklmnop") for _ in range(rnd.randint(2, 8))) for _ in range(60)]
    text = lambda n: " ".join(rnd.choice(words) for _ in range(n))
    passage, item = " ".join(rnd.choice(words) + rnd.choice(("", ",")) for _ in range(55)), text(14)
    plain = {k: text(rnd.randint(70, 85)) for k in range(N)}
    docs = [(k, t) for k, t in plain.items()]
    docs += [(1000, plain[7]), (1001, plain[7] + " tail"), (None, plain[8]), (1002, plain[9]), (1002, plain[9])]  # near copies, one of each group stays
    for k in (2000, 2001, 2002):
        plain[k] = f"{text(40)} {text(35)} "
        docs.append((k, plain[k] + passage))
    docs += [(3000, f"{text(40)} {item} {text(30)}")]  # holds a benchmark item
    docs += [(4000, "too short"), (4001, None), (4002, ""), (4003, "again and again and " * 20)]  # against the rules
    return plain, passage, item, docs


def test_stages_take_effect(spark, tmp_path):
    plain, passage, item, docs = corpus()
    assert len(passage.split()) == 55 and 200 <= len(passage) < 400
    rows = [(i, t, "en", "src", len(t or "")) for i, t in docs]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    table = spark.read.parquet(f"{tmp_path}/documents.parquet")
    held, seen = table, {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        held = stage(spark, held, str(tmp_path))
        assert held.columns == table.columns and held.schema["n_chars"].dataType == table.schema["n_chars"].dataType
        held.write.parquet(f"{tmp_path}/{name}")
        held = spark.read.parquet(f"{tmp_path}/{name}")
        seen[name] = [(r.doc_id, r.text) for r in held.collect()]
    ids = lambda name: sorted((str(i) for i, _ in seen[name]))
    good = {*map(str, range(N)), "2000", "2001", "2002", "3000"}
    assert set(ids("quality rules")) == good | {"1000", "1001", "1002", "None"}
    assert ids("n-gram Jaccard join") == sorted(good)
    assert ids("suffix-array dedup") == sorted(good)
    left = dict(seen["suffix-array dedup"])
    assert all(left[k] == plain[k].rstrip(" ") or left[k] == plain[k] or left[k] + " " == plain[k] for k in (2000, 2001, 2002))
    assert all(left[k] == plain[k] for k in range(N))
    assert ids("benchmark decontamination") == sorted(good - {"3000"})
    packed = corpus_pipeline.run(spark, str(tmp_path)).collect()
    library = bpe.encoder(bpe.tokenizer_path("byte_bpe_50k.json")).library
    final = dict(seen["benchmark decontamination"])
    assert {r.doc_id: r.length for r in packed} == {k: len(library.encode(t, add_special_tokens=False).ids) + 1 for k, t in final.items()}
    fill = {}
    for r in packed:
        fill[r.sequence_id] = fill.get(r.sequence_id, 0) + r.length
    assert max(fill.values()) <= 1024 and len(fill) <= -(-len(packed) // 4) + 1  # texts of about 230 tokens: four fit


def test_an_empty_table_goes_through(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, "a b c")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
