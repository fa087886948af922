"""Token matrices against sequential best-fit decreasing and the library's ids."""

import random
from collections import Counter, defaultdict

import numpy as np

from hostgraph.llm import bpe, matrices, queries


def sequential(lengths, capacity):
    bins = []
    for n in sorted(lengths, reverse=True):
        fits = [b for b in bins if sum(b) + n <= capacity]
        if fits:
            min(fits, key=lambda b: capacity - sum(b)).append(n)
        else:
            bins.append([n])
    return Counter(sum(b) for b in bins)


def test_plan_is_best_fit_decreasing():
    rnd = random.Random(6)
    for capacity in (1, 7, 32, 100):
        for _ in range(25):
            lengths = [rnd.choice([rnd.randint(1, capacity), 1 + capacity // 3]) for _ in range(rnd.randint(0, 150))]
            histogram = Counter(lengths)
            plan, bins, ranks = matrices.BestFitDecreasing(histogram, capacity), defaultdict(list), Counter()
            places = sorted(plan.places)
            for k, (length, low, first, offset, copies) in enumerate(places):
                high = places[k + 1][1] if k + 1 < len(places) and places[k + 1][0] == length else histogram[length]
                assert low == ranks[length]
                for nth in range(high - low):
                    bins[first + nth // copies].append((offset + nth % copies * length, length))
                ranks[length] = high
            assert ranks == histogram and set(bins) == set(range(plan.sequences))
            for parts in bins.values():
                parts.sort()
                assert [o for o, _ in parts] == np.cumsum([0, *(n for _, n in parts)])[:-1].tolist()
            # which of two equally full sequences gets a piece is free, so fills are compared
            assert Counter(sum(n for _, n in parts) for parts in bins.values()) == sequential(lengths, capacity)


def test_tree_finds_the_least_capacity():
    tree = matrices.CapacityTree(20)
    for gap in (3, 9, 20):
        tree.mark(gap, True)
    assert [tree.least(n) for n in (1, 3, 4, 9, 10, 20, 21)] == [3, 3, 9, 9, 20, 20, 0]
    tree.mark(9, False)
    assert tree.least(4) == 20


def test_token_matrices_are_lossless(spark, tmp_path):
    path = bpe.tokenizer_path(queries.VOCABULARY)
    library = bpe.encoder(path).library
    rnd = random.Random(7)
    texts = [None, "", *(" ".join(rnd.choice(["alpha", "b", "gamma ray", "é"]) for _ in range(rnd.choice([1, 5, 40, 300]))) for _ in range(80)), "many words here " * 1500]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    ids = {i: [*library.encode(t or "", add_special_tokens=False).ids, 2] for i, t in enumerate(texts)}
    options = {"capacity": 128, "pad_id": 7, "rows": 4, "block_tokens": 3000}
    got = matrices.token_matrices(docs, path, **options).collect()
    found = defaultdict(dict)
    assert len({m.matrix_id for m in got}) == len(got) > 5
    for m in got:
        assert (m.capacity, m.id_bytes) == (128, 2)
        held, positions = (np.frombuffer(x, "<u2").reshape(m.n_sequences, 128) for x in (m.ids, m.positions))
        for k in range(m.n_sequences):
            ends = m.cumulative[k]
            assert ends[0] == 0 and len(ends) - 1 == len(m.doc_ids[k]) == len(m.pieces[k]) == len(m.starts[k]) > 0
            assert (held[k, ends[-1] :] == 7).all() and (positions[k, ends[-1] :] == 0).all()
            for j, doc in enumerate(m.doc_ids[k]):
                assert positions[k, ends[j] : ends[j + 1]].tolist() == list(range(ends[j + 1] - ends[j]))
                found[doc][m.starts[k][j]] = held[k, ends[j] : ends[j + 1]].tolist()
    assert {i: [x for _, part in sorted(parts.items()) for x in part] for i, parts in found.items()} == ids
    tokens = sum(map(len, ids.values()))
    assert sum(m.n_sequences for m in got) <= -(-tokens // 128) + -(-tokens // 3000) + docs.rdd.getNumPartitions()
    matrices.write_matrices(docs, path, f"{tmp_path}/matrices", **options)
    back = matrices.read_documents(spark, f"{tmp_path}/matrices").collect()
    assert {r.doc_id: (r.n_tokens, np.frombuffer(r.ids, "<u2").tolist()) for r in back} == {i: (len(x), x) for i, x in ids.items()}
    assert matrices.token_matrices(docs.limit(0), path).count() == 0
    unnamed = spark.createDataFrame([(None, "a b", 1), (None, "a b", 1), (3, None, 2)], "doc_id long, text string, ids int")
    assert sorted(str(x) for m in matrices.token_matrices(unnamed, path).collect() for r in m.doc_ids for x in r) == ["3", "None", "None"]
    assert "op4_token_matrices" in queries.queries()
