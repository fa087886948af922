"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Patterns are the windows of consecutive benchmark words. A table gives for each block of two words how far the
search may shift; a block that no pattern holds skips every window across it, so one block in nine is looked at
for windows of ten words. A window whose last block has shift 0 picks its bucket of test strings by that suffix,
and the words themselves are compared before a hit counts.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.llm.common import BYTE_VALUE, IS_ALNUM, LOWER, Rolling, lean, mix, steps, stored, text_bytes, word_spans

#: Benchmark text that one broadcast may hold. A larger benchmark is searched in several passes of this size.
PATTERN_BYTES = 16 << 20
BLOCK = 2


def plain_words(text: str | None) -> list[bytes]:
    """The words of one text: A-Z lower-cased, letters, digits and everything beyond ASCII."""
    data = LOWER[np.frombuffer((text or "").encode(), np.uint8)]
    starts, ends, _ = word_spans(IS_ALNUM[data], np.array([0, len(data)]))
    raw = data.tobytes()
    return [raw[s:e] for s, e in zip(starts.tolist(), ends.tolist(), strict=True)]


def word_keys(words: list[bytes]) -> np.ndarray:
    data = np.frombuffer(b"".join(words), np.uint8)
    ends = np.cumsum([len(w) for w in words])
    return mix(Rolling(BYTE_VALUE[data]).of(ends - np.array([len(w) for w in words]), ends)) if words else np.zeros(0, np.uint64)


def blocks(keys: np.ndarray, size: int) -> np.ndarray:
    """One key for each run of ``size`` words."""
    if size == 1:
        return keys
    return mix(keys[:-1] * np.uint64(0x9E3779B97F4A7C15) + keys[1:]) if len(keys) > 1 else np.zeros(0, np.uint64)


class WuManber:
    """Shift table, suffix buckets and test strings for patterns of one length in words."""

    def __init__(self, length: int, patterns: dict[bytes, list[str]]):
        self.length, self.block = length, min(BLOCK, length)
        self.items = list(patterns.values())
        shift: dict[int, int] = {}
        self.bucket: dict[int, list[tuple[bytes, int]]] = defaultdict(list)
        reach = length - self.block
        for n, pattern in enumerate(patterns):
            found = blocks(word_keys(pattern.split(b" ")), self.block).tolist()
            for at, key in enumerate(found):
                shift[key] = min(shift.get(key, reach), reach - at)
            self.bucket[found[-1]].append((pattern, n))
        self.keys = np.array(sorted(shift), np.uint64)
        self.shift = np.array([shift[k] for k in self.keys.tolist()], np.int64)
        self.seen = np.zeros(1 << 20, bool)
        self.seen[self.keys & np.uint64((1 << 20) - 1)] = True

    def shifts(self, keys: np.ndarray) -> np.ndarray:
        """The shift of each block; past the last offset of a pattern (no pattern holds it): the whole length."""
        out = np.full(len(keys), self.length, np.int64)
        maybe = np.flatnonzero(self.seen[keys & np.uint64((1 << 20) - 1)])
        at = np.minimum(np.searchsorted(self.keys, keys[maybe]), len(self.keys) - 1)
        held = self.keys[at] == keys[maybe]
        out[maybe[held]] = self.shift[at[held]]
        return out

    def search(self, raw: bytes, starts: np.ndarray, ends: np.ndarray, key: np.ndarray, bounds: np.ndarray) -> Iterator[tuple[int, int]]:
        """First word and pattern number of every occurrence; ``bounds`` are the rows' first words."""
        reach = self.length - self.block
        probes = []
        counts = np.diff(bounds)
        long = np.flatnonzero(counts >= self.length)
        if not len(long):
            return
        # the blocks at reach, 2 reach + 1, ... of each row: every window holds exactly one of them
        stride = reach + 1
        n = (counts[long] - self.block + 1) // stride
        row = np.repeat(np.arange(len(long)), n)
        nth = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        probes = bounds[long][row] + reach + nth * stride
        pair = blocks(key, self.block)
        first = self.shifts(pair[probes])
        hit = np.flatnonzero(first <= reach)
        if not len(hit):
            return
        # a window across probe p has its last block at p .. p + reach, and not before p + shift
        last = (probes[hit][:, None] + np.arange(stride)[None, :])[np.arange(stride)[None, :] >= first[hit][:, None]]
        owner = np.repeat(long[row[hit]], (stride - first[hit]))
        inside = (last + self.block <= bounds[owner + 1]) & (last - reach >= bounds[owner])
        last = last[inside]
        last = last[self.shifts(pair[last]) == 0]
        for end, suffix in zip(last.tolist(), pair[last].tolist(), strict=True):
            begin = end - reach
            size = ends[begin : begin + self.length] - starts[begin : begin + self.length]
            for pattern, n in self.bucket.get(suffix, ()):
                if len(pattern) == int(size.sum()) + self.length - 1 and pattern == b" ".join(raw[s:e] for s, e in zip(starts[begin : begin + self.length].tolist(), ends[begin : begin + self.length].tolist(), strict=True)):
                    yield begin, n


def tables(items: list[tuple[str, str | None]], window: int) -> list[WuManber]:
    """One search for each pattern length: ``window`` words, and the whole text of shorter items."""
    by_length: dict[int, dict[bytes, list[str]]] = defaultdict(lambda: defaultdict(list))
    for name, text in items:
        words = plain_words(text)
        size = min(window, len(words))
        for at in range(len(words) - size + 1 if size else 0):
            by_length[size][b" ".join(words[at : at + size])].append(name)
    return [WuManber(size, patterns) for size, patterns in sorted(by_length.items())]


def shards(benchmark: DataFrame, id_column: str, text_column: str, limit: int) -> Iterator[list[tuple[str, str | None]]]:
    """The benchmark's rows in lists of at most ``limit`` bytes of text, one item at least."""
    rows = benchmark.select(F.col(id_column).cast("string").alias("a"), F.col(text_column).alias("b")).where("a is not null and b is not null")
    held, size = [], 0
    for name, text in rows.toLocalIterator():
        more = len(text.encode())
        if held and size + more > limit:
            yield held
            held, size = [], 0
        held.append((name, text))
        size += more
    yield held


FOUND = "hits array<int>, items array<string>"


def scan(docs: DataFrame, searches: list[WuManber], carried: str) -> tuple[DataFrame, Broadcast]:
    """Adds n_words, the hit word positions and the found items to rows (carried..., body); and the tables as they were sent out."""
    spec = docs.sparkSession.sparkContext.broadcast(searches)
    names = [x for x in docs.columns if x != "body"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column("body"))
            for i, j in steps(offsets):
                part, at = LOWER[data[offsets[i] : offsets[j]]], offsets[i : j + 1] - offsets[i]
                starts, ends, bounds = word_spans(IS_ALNUM[part], at)
                key = mix(Rolling(BYTE_VALUE[part]).of(starts, ends))
                raw = part.tobytes()
                hits, items = [set() for _ in range(j - i)], [set() for _ in range(j - i)]
                for search in spec.value:
                    found = list(search.search(raw, starts, ends, key, bounds))
                    for row, (begin, n) in zip((np.searchsorted(bounds, [x for x, _ in found], "right") - 1).tolist(), found, strict=True):
                        hits[row].update(range(begin - int(bounds[row]), begin - int(bounds[row]) + search.length))
                        items[row].update(search.items[n])
                own = batch.slice(i, j - i)
                yield pa.RecordBatch.from_arrays(
                    [*(own.column(x) for x in names), pa.array(np.diff(bounds), pa.int64()), pa.array([sorted(x) for x in hits], pa.list_(pa.int32())), pa.array([sorted(x) for x in items], pa.list_(pa.string()))],
                    names=[*names, "n_words", "hits", "items"],
                )

    return docs.mapInArrow(lean(run), f"{carried}, n_words long, {FOUND}"), spec


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", item_column: str = "item_id", item_text: str = "text", window: int = 10, pattern_bytes: int = PATTERN_BYTES, keep: list[str] | None = None) -> DataFrame:
    """Occurrences of benchmark windows in documents: ``doc_id, n_words, hits, items`` and the columns of ``keep``.

    ``hits`` holds the positions (from 0) of the words inside any occurrence, ``items`` the ids of the items with an
    occurring window, as sorted text. Null and empty texts have no words and no hits; items with null text or null
    id have no windows; repeated rows each keep a row of their own; an empty benchmark hits nothing. Only the named
    columns are read. The benchmark is broadcast in shards of ``pattern_bytes``; each shard is a pass over the
    documents whose hits are stored before the next shard is read, so sizes are bounded whatever the benchmark's. A text longer than a step is held by one task.
    """
    body = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("body"), *(F.col(x).alias(f"kept_{x}") for x in keep or []))
    carried = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in body.schema if f.name != "body")
    parts = shards(benchmark, item_column, item_text, pattern_bytes)
    first, second = next(parts), next(parts, None)
    if second is None:
        return scan(body, tables(first, window), carried)[0]
    row = stored(body.withColumn("body_row", F.monotonically_increasing_id()))
    whole, hits = None, None
    for items in chain([first, second], parts):
        scanned, held = scan(row, tables(items, window), f"{carried}, body_row long")
        scanned = stored(scanned)
        held.destroy()  # one shard's tables at a time are on the driver and the executors
        whole = scanned.drop("hits", "items") if whole is None else whole
        own = scanned.where(F.size("hits") > 0).select("body_row", "hits", "items")
        hits = own if hits is None else hits.unionByName(own)
    every = hits.groupBy("body_row").agg(*(F.array_sort(F.array_distinct(F.flatten(F.collect_list(x)))).alias(x) for x in ("hits", "items")))
    none = [F.coalesce(x, F.expr("array()").cast(kind)).alias(x) for x, kind in (("hits", "array<int>"), ("items", "array<string>"))]
    return whole.join(every, "body_row", "left").select(*whole.drop("body_row").columns, *none)


def digest(found: DataFrame) -> DataFrame:
    """The contract's columns from the operator's positions and items."""
    return found.select(
        "doc_id",
        "n_words",
        F.size("hits").cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"),
        (F.size("hits") > 0).alias("contaminated"),
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents without any occurrence, with all their columns."""
    columns = docs.columns
    found = find_contamination(docs, benchmark, keep=columns, **options)
    return found.where(F.size("hits") == 0).select(*(F.col(f"kept_{x}").alias(x) for x in columns))


def items_digest(items: list[str]) -> str:
    """The digest of found items, for tests."""
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
