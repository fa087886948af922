"""What the operators' Python workers hold."""

import random
import tracemalloc

import numpy as np
import pyarrow as pa

from hostgraph.llm import rules, suffixes
from hostgraph.llm.bpe import encoder, tokenizer_path
from hostgraph.llm.common import Rolling, lean, text_bytes


def batch_of_texts(n: int, size: int) -> pa.RecordBatch:
    rnd = random.Random(5)
    texts = [rnd.randbytes(size // 2).hex() for _ in range(n)]
    ids = pa.array(range(n), pa.int64())
    return pa.RecordBatch.from_arrays([ids, ids, pa.array(texts)], names=["a", "b", "body"])


def test_a_step_of_the_suffix_search_is_small_and_what_it_holds_is_given_back():
    batch = batch_of_texts(200, 20_000)

    def run(batches):
        for batch in batches:
            yield from suffixes.runs_of(batch, *text_bytes(batch.column("body")), 200, 64)

    list(run([batch.slice(0, 2)]))
    tracemalloc.start()
    try:
        before = tracemalloc.get_traced_memory()[0]
        for part in lean(run)([batch]):
            assert part.num_rows
        after, peak = tracemalloc.get_traced_memory()
    finally:
        tracemalloc.stop()
    assert peak - before < 40 << 20
    assert after - before < 4 << 20
    assert len(Rolling._up) == len(suffixes.Other._up) == 1


def test_steps_of_any_size_find_the_same_runs():
    batch = batch_of_texts(9, 30_000)
    data, offsets = text_bytes(batch.column("body"))
    found = [pa.Table.from_batches(suffixes.runs_of(batch, data, offsets, 200, 64, step=step)).to_pydict() for step in (40_000, 1 << 20)]
    assert found[0] == found[1]
    assert sum(found[0]["count"]) == sum(np.diff(offsets) - 199)


def test_a_step_of_the_rules_is_small():
    batch = batch_of_texts(200, 20_000)
    batch = pa.RecordBatch.from_arrays([pa.array(["en"] * 200), batch.column("body")], names=["lang", "body"])
    tracemalloc.start()
    try:
        before = tracemalloc.get_traced_memory()[0]
        for _, _, data, offsets in rules.by_language(batch):
            np.unique(rules.grams(*rules.stream(data, offsets))[0], return_inverse=True)
            rules.base_counts(data, offsets)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak - before < 16 << 20


def test_a_task_of_another_kind_drops_the_encoder():
    path = tokenizer_path("byte_bpe_50k.json")
    own = encoder(path)
    list(lean(lambda batches: batches, "encoder")([]))
    assert encoder(path) is own
    seen = list(lean(lambda batches: iter([encoder.cache_info().currsize]))([]))
    assert seen == [0]
