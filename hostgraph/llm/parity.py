"""N-gram Jaccard join by parity sketches: XORs of shingle hashes by part, a pigeonhole join in size bands, exact verification.

A document's shingles are dealt into parts by hash, and each part keeps the XOR of its hashes. A shingle that only one of
two documents has changes one part at most, so the number of parts that differ is a lower bound of the symmetric
difference. Documents linked at the threshold differ in d shingles at most, so with d + 1 parts one must be equal: equal
parts are the join's keys. d follows from the sizes, so each band of sizes has its own number of parts; sizes of linked
documents are in one band or in two neighbouring ones, and a band's scheme serves both.

Equal sets are one node. Links only have to connect what is linked, so the nodes of a key are first compared with one
pivot. Of those still in different components, parity bit sketches, whose Hamming distance is a lower bound, too, tell
which may be linked: first a forest of a key's closest pairs is compared on whole sets, at the end every pair that the
sketches allow and that is still in different components.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.llm.common import BYTE_VALUE, IS_SPACE, LOWER, Rolling, bounded, free, lean, mix, steps, stored, text_bytes, word_spans
from hostgraph.llm.components import components

LOW = np.uint64(0x9E3779B97F4A7C15)
#: Members of one pivot that one task compares.
SPREAD = 2000
#: Shingles of the sets that one task compares by bit sketches at once.
WEIGHT = 10_000_000
#: Bits of a sketch for each shingle that may differ.
BITS = 16
PIVOT_ROUNDS = 2
FOREST_ROUNDS = 2


def shingles(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, one text after another, and the n + 1 offsets of the texts in them."""
    data = LOWER[data]
    starts, ends, bounds = word_spans(~IS_SPACE[data], offsets)
    key = mix(Rolling(BYTE_VALUE[data]).of(starts, ends) + (ends - starts).astype(np.uint64))
    count = np.diff(bounds)
    short = np.minimum(count, width)
    size = np.where(count > 0, count - short + 1, 0)
    owner = np.repeat(np.arange(len(count)), size)
    first = bounds[owner] + np.arange(len(owner)) - np.repeat(np.cumsum(size) - size, size)
    value = np.zeros(len(owner), np.uint64)
    for k in range(width):
        held = k < short[owner]
        value = np.where(held, mix(value * LOW + key[np.minimum(first + k, max(0, len(key) - 1))] + np.uint64(k + 1)) if len(key) else value, value)
    order = np.lexsort((value, owner))
    owner, value = owner[order], value[order]
    new = np.ones(len(owner), bool)
    new[1:] = (owner[1:] != owner[:-1]) | (value[1:] != value[:-1])
    owner, value = owner[new], value[new]
    return value, np.searchsorted(owner, np.arange(len(count) + 1))


class Schemes:
    """Bands of set sizes and the parts of each, for links of at least ``percent`` percent."""

    def __init__(self, percent: int):
        self.percent = percent
        self.first = [1]
        self.parts: list[int] = []
        self.spare: list[int] = []

    def grow(self, size: int) -> None:
        while self.first[-1] <= size or len(self.parts) < len(self.first) - 1:
            largest = self.partner(self.first[-1])
            self.first.append(largest + 1)
            low, a = self.first[-2], largest  # the least and the largest set of this band
            d = self.apart(a, self.partner(a))
            spare = 0
            for _ in range(4):  # parts without shingles are no keys: so many more parts that a few may be empty
                parts = d + 1 + spare
                spare = 2 + math.ceil(2 * parts * math.exp(-low / parts))
            self.parts.append(d + 1 + spare if d else 0)
            self.spare.append(spare)

    def partner(self, n: int) -> int:
        """The largest set that can be linked to one of n."""
        return n * 100 // self.percent

    def apart(self, n, m):
        """The most shingles that only one of two linked sets of n and m can have."""
        return (100 - self.percent) * (n + m) // (100 + self.percent)

    def band(self, size: np.ndarray) -> np.ndarray:
        self.grow(int(size.max(initial=1)))
        return np.searchsorted(np.array(self.first), size, "right") - 1


@functools.cache
def schemes(percent: int) -> Schemes:
    return Schemes(percent)


def sketch_keys(value: np.ndarray, bounds: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Join keys of several sets: set number, key, and whether the set is in the scheme's own (lower) band."""
    plan = schemes(percent)
    size = np.diff(bounds)
    band = plan.band(np.maximum(size, 1))
    out = []
    for lower in (True, False):
        scheme = band if lower else band - 1
        parts = np.where((scheme >= 0) & (size > 0), np.array([*plan.parts, 0])[scheme], 0)
        spare = np.array([*plan.spare, 0])[scheme]
        used = np.repeat(parts > 0, size)
        owner = np.repeat(np.arange(len(size)), size)[used]
        v = value[used]
        begin = np.cumsum(parts) - parts
        slot = begin[owner] + (mix(v ^ np.uint64(0x5BD1E995)) % np.maximum(parts, 1).astype(np.uint64)[owner]).astype(np.int64)
        order = np.argsort(slot, kind="stable")
        slot, v = slot[order], v[order]
        first = np.flatnonzero(np.concatenate([[True], slot[1:] != slot[:-1]])) if len(slot) else np.zeros(0, np.int64)
        total = int(parts.sum())
        sketch, filled = np.zeros(total, np.uint64), np.zeros(total, bool)
        if len(first):
            sketch[slot[first]] = np.bitwise_xor.reduceat(mix(v), first)
            filled[slot[first]] = True
        owner = np.repeat(np.arange(len(size)), parts)
        part = (np.arange(total) - begin[owner]).astype(np.uint64)
        empty = parts - np.bincount(owner[filled], minlength=len(size))
        emit = filled | (empty > spare)[owner]  # with so many empty parts the equal ones may all be empty
        owner = owner[emit]
        key = mix(sketch[emit] ^ mix((scheme[owner].astype(np.uint64) << np.uint64(32)) + part[emit] + np.uint64(1)))
        out.append((owner, key, np.full(len(owner), lower)))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def bit_sketches(value: np.ndarray, bounds: np.ndarray, percent: int, lower: bool) -> list[bytes]:
    """One parity bit sketch a set, of the length that its scheme has (its own band's, or that of the band below): ``BITS`` bits a shingle that may differ.

    A shingle that only one of two sets has flips one bit, so their Hamming distance is at most their symmetric difference.
    """
    plan = schemes(percent)
    size = np.diff(bounds)
    scheme = plan.band(np.maximum(size, 1)) - (0 if lower else 1)
    words = np.where((scheme >= 0) & (size > 0), np.array([*(-(-BITS * p // 64) for p in plan.parts), 0])[scheme], 0)
    owner = np.repeat(np.arange(len(size)), size)
    used = words[owner] > 0
    begin = np.cumsum(words) - words
    bit = 64 * begin[owner[used]] + (mix(value[used] ^ np.uint64(0x2545F4914F6CDD1D)) % (64 * words[owner[used]]).astype(np.uint64)).astype(np.int64)
    held = np.packbits((np.bincount(bit, minlength=64 * int(words.sum())) & 1).astype(bool), bitorder="little").tobytes()
    return [held[8 * b : 8 * (b + w)] for b, w in zip(begin.tolist(), words.tolist(), strict=True)]


def set_names(value: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two fingerprints of each set."""
    def total(x: np.ndarray) -> np.ndarray:
        held = np.concatenate([np.zeros(1, np.uint64), np.cumsum(x, dtype=np.uint64)])
        return held[bounds[1:]] - held[bounds[:-1]]

    size = np.diff(bounds).astype(np.uint64)
    return mix(total(mix(value + np.uint64(3))) + size), mix(total(mix(value ^ LOW)) ^ size)


def rows_of(docs: DataFrame, width: int, columns: str, make) -> DataFrame:
    """Runs ``make(batch, i, j, value, bounds)`` over steps of rows that have a column ``body``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            data, offsets = text_bytes(batch.column("body"))
            for i, j in steps(offsets):
                yield make(batch, i, j, *shingles(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], width), seen)

    return docs.mapInArrow(lean(run), columns)


def named(docs: DataFrame, id_column: str, text_column: str, width: int) -> DataFrame:
    """``doc_id, n, node, twin``: each document's set size and its set's names; an empty set's names are null."""
    body = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("body"))

    def make(batch, i, j, value, bounds, seen):
        one, two = set_names(value, bounds)
        size = np.diff(bounds)
        return pa.RecordBatch.from_arrays([batch.column("doc_id").slice(i, j - i), pa.array(size, pa.int64()), pa.array(one.view(np.int64), mask=size == 0), pa.array(two.view(np.int64), mask=size == 0)], names=["doc_id", "n", "node", "twin"])

    return rows_of(body, width, f"doc_id {body.schema['doc_id'].dataType.simpleString()}, n long, node long, twin long", make)


def fresh(one: np.ndarray, size: np.ndarray, seen: set[int]) -> np.ndarray:
    """The sets that this task has not met before; what it remembers is bounded, forgetting costs repeats alone."""
    if len(seen) > 200_000:
        seen.clear()
    keep = []
    for k, (name, n) in enumerate(zip(one.tolist(), size.tolist(), strict=True)):
        if n and name not in seen:
            seen.add(name)
            keep.append(k)
    return np.array(keep, np.int64)


def keyed(docs: DataFrame, text_column: str, width: int, percent: int) -> DataFrame:
    """``key, node, n, lower`` of every distinct set, at least once."""

    def make(batch, i, j, value, bounds, seen):
        one = set_names(value, bounds)[0]
        size = np.diff(bounds)
        keep = fresh(one, size, seen)
        at = np.concatenate([np.arange(bounds[k], bounds[k + 1]) for k in keep]) if len(keep) else np.zeros(0, np.int64)
        owner, key, lower = sketch_keys(value[at], np.concatenate([[0], np.cumsum(size[keep])]).astype(np.int64), percent)
        return pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(one.view(np.int64)[keep][owner]), pa.array(size[keep][owner], pa.int32()), pa.array(lower)], names=["key", "node", "n", "lower"])

    return rows_of(docs.select(F.col(text_column).alias("body")), width, "key long, node long, n int, lower boolean", make)


def shared_keys(rows: DataFrame) -> DataFrame:
    """The rows of keys that two sets or more have, one at least in the lower band, each set once.

    Keys pass by in order, lower bands first, so the first row of a key tells whether it has a lower one, and only rows
    of one and the same set ever wait for the next batch.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: pa.RecordBatch | None = None
        last, good = None, False  # the key and set that were passed by last, if their key was judged
        for batch in batches:
            if waiting is not None:
                batch = pa.concat_batches([waiting, batch])
            if not batch.num_rows:
                continue
            key, node = batch.column("key").to_numpy(), batch.column("node").to_numpy()
            new = np.concatenate([[True], key[1:] != key[:-1]])
            first, group = np.flatnonzero(new), np.cumsum(new) - 1
            ok = batch.column("lower").to_numpy(zero_copy_only=False)[first] & (np.minimum.reduceat(node, first) != np.maximum.reduceat(node, first))
            judged = last is not None and key[0] == last[0]
            if judged:
                ok[0] = good
            keep = ok[group] & np.concatenate([[not (judged and node[0] == last[1])], new[1:] | (node[1:] != node[:-1])])
            tail = first[-1]
            open_end = not ok[-1] and bool(batch.column("lower")[tail].as_py()) and not (judged and len(first) == 1)
            yield batch.slice(0, tail if open_end else None).filter(pa.array(keep[:tail] if open_end else keep))
            waiting = batch.slice(tail) if open_end else None
            last, good = (None, False) if open_end else ((key[-1], node[-1]), bool(ok[-1]))

    return rows.sortWithinPartitions("key", F.desc("lower"), "node").mapInArrow(lean(run), "key long, node long, n int, lower boolean")


def texts_of(docs: DataFrame, nodes: DataFrame, text_column: str, width: int) -> DataFrame:
    """``node, z``: one text, as zstd bytes, for each of the nodes."""

    def make(batch, i, j, value, bounds, seen):
        one = set_names(value, bounds)[0]
        keep = fresh(one, np.diff(bounds), seen)
        own = batch.column("body").slice(i, j - i).cast(pa.binary()).take(pa.array(keep))
        raw = [x.as_buffer() for x in own]
        return pa.RecordBatch.from_arrays([pa.array(one.view(np.int64)[keep]), pa.array([pa.compress(x, codec="zstd", asbytes=True) for x in raw], pa.binary()), pa.array([x.size for x in raw], pa.int64())], names=["node", "z", "size"])

    texts = rows_of(docs.select(F.col(text_column).alias("body")), width, "node long, z binary, size long", make)
    return texts.join(nodes, "node", "left_semi").dropDuplicates(["node"])


def verified(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """``a, b, linked`` for stored pairs (a, b), which are deleted: a's members come sorted behind it, each compared with it on whole sets; an a with many members is in several tasks.

    Sums by key and the members' names are stored, so Spark knows their sizes: small ones are broadcast, and only texts in
    a pair are shuffled; joins with larger ones can be split where a key is common.
    """
    many = stored(pairs.groupBy("a").agg(F.ceil(F.count("*") / F.lit(SPREAD)).alias("tasks")))
    dealt = pairs.join(many, "a").withColumn("salt", F.pmod(F.xxhash64("b", F.lit(5)), F.col("tasks")))
    member = dealt.select("a", "salt", F.col("b").alias("node"))
    pivot = dealt.select("a", "salt", F.col("a").alias("node")).distinct()
    places = stored(pivot.withColumn("member", F.lit(False)).unionByName(member.withColumn("member", F.lit(True))))
    nodes = stored(places.select("node").distinct())
    rows = places.join(texts.join(bounded(nodes), "node", "left_semi"), "node")
    rows = rows.repartition("a", "salt").sortWithinPartitions("a", "salt", "member")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pivot, own = None, np.zeros(0, np.uint64)
        for batch in batches:
            names, nodes, member = batch.column("a").to_pylist(), batch.column("node").to_pylist(), batch.column("member").to_pylist()
            raw = [pa.decompress(z.as_buffer(), n, codec="zstd", asbytes=True) for z, n in zip(batch.column("z"), batch.column("size").to_pylist(), strict=True)]
            offsets = np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64)
            data = np.frombuffer(b"".join(raw), np.uint8)
            out = []
            for i, j in steps(offsets):
                value, bounds = shingles(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], width)
                for k in range(i, j):
                    held = value[bounds[k - i] : bounds[k - i + 1]]
                    if not member[k]:
                        pivot, own = names[k], held
                        continue
                    both = common(own, held)
                    out.append((pivot, nodes[k], 100 * both >= percent * (len(own) + len(held) - both)))
            a, b, linked = zip(*out, strict=True) if out else ((),) * 3
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(linked, pa.bool_())], names=["a", "b", "linked"])

    out = stored(rows.select("a", "node", "member", "z", "size").mapInArrow(lean(run), "a long, b long, linked boolean"))
    free(pairs, many, places, nodes)
    return out


def common(a: np.ndarray, b: np.ndarray) -> int:
    """How many values two sorted sets share."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    return int(np.sum(b[at] == a))


def labelled(rows: DataFrame, roots: DataFrame | None) -> DataFrame:
    """Rows with the component ``root`` of their node."""
    if roots is None:
        return rows.withColumn("root", F.col("node"))
    return rows.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))


def unresolved(rows: DataFrame, roots: DataFrame | None) -> DataFrame:
    """Rows of keys whose nodes are in two components or more, stored. The keys are stored before, so their join is a broadcast or one that can be split."""
    own = labelled(rows.drop("root"), roots)
    mixed = stored(own.groupBy("key").agg(F.min("root").alias("p"), F.max("root").alias("q"), F.max("lower").alias("low")).where("p <> q and low").select("key"))
    out = stored(own.join(mixed, "key"))
    free(mixed)
    return out


def possible(percent: int):
    """Whether the sizes n and m of two sets allow a link."""
    return (100 * F.least("n", "m") >= percent * F.greatest("n", "m"))


def pivot_pairs(rows: DataFrame, percent: int, turn: int) -> DataFrame:
    """For each node of a mixed key, of the keys' pivots outside its component the one that most of its keys have; stored pairs (a, b)."""
    order = F.struct(F.xxhash64("node", F.lit(turn)).alias("h"), "node", F.col("n").alias("m"), F.col("root").alias("other"))
    pivots = stored(rows.where("lower").groupBy("key").agg(F.min(order).alias("p")))
    pairs = rows.join(pivots, "key").select("node", "n", "root", F.col("p.node").alias("a"), F.col("p.m").alias("m"), F.col("p.other").alias("other")).where("root <> other").where(possible(percent))
    count = pairs.groupBy("node", "a").agg(F.count("*").alias("keys"))
    out = stored(count.groupBy("node").agg(F.max(F.struct("keys", "a")).alias("best")).select(F.col("best.a").alias("a"), F.col("node").alias("b")))
    free(pivots)
    return out


def sketched(texts: DataFrame, nodes: DataFrame, width: int, percent: int) -> DataFrame:
    """``node, low, up``: the bit sketches of the given nodes, for the scheme of their own band and for the one below."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = [pa.decompress(z.as_buffer(), n, codec="zstd", asbytes=True) for z, n in zip(batch.column("z"), batch.column("size").to_pylist(), strict=True)]
            offsets = np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64)
            data = np.frombuffer(b"".join(raw), np.uint8)
            for i, j in steps(offsets):
                value, bounds = shingles(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], width)
                held = [pa.array(bit_sketches(value, bounds, percent, lower), pa.binary()) for lower in (True, False)]
                yield pa.RecordBatch.from_arrays([batch.column("node").slice(i, j - i), *held], names=["node", "low", "up"])

    return texts.join(nodes, "node", "left_semi").mapInArrow(lean(run), "node long, low binary, up binary")


def close_pairs(rows: DataFrame, sketches: DataFrame, percent: int, forest: bool) -> DataFrame:
    """``key, a, b``, stored: nodes of different components that share a key and whose sizes and Hamming distance allow a link.

    All of them, or with ``forest`` of each key (or pair of its blocks) only as many as could connect its components, the
    closest first, which are fewer than its nodes. Distances are taken inside the task that holds a key's sketches, so only pairs that may be linked become rows. A key of
    many nodes is dealt into blocks, each pair of which is a task's work of its own.
    """
    many = stored(rows.groupBy("key").agg(F.ceil(F.greatest(F.count("*") / F.lit(SPREAD), F.sum("n") / F.lit(WEIGHT))).cast("int").alias("blocks")))
    dealt = rows.join(many, "key").withColumn("block", F.pmod(F.xxhash64("node", F.lit(9)), F.col("blocks")).cast("int"))
    dealt = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumns({"u": F.least("block", "other"), "v": F.greatest("block", "other")})
    held = dealt.join(sketches, "node").select("key", "u", "v", "block", "node", "root", "n", "lower", F.when(F.col("lower"), F.col("low")).otherwise(F.col("up")).alias("sketch"))
    plan = schemes(percent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: pa.RecordBatch | None = None
        for batch in batches:
            if waiting is not None:
                batch = pa.concat_batches([waiting, batch])
            if not batch.num_rows:
                continue
            name = [batch.column(c).to_numpy() for c in ("key", "u", "v")]
            new = np.concatenate([[True], np.any([x[1:] != x[:-1] for x in name], axis=0)])
            first = np.flatnonzero(new)
            out = [found(batch.slice(p, q - p), plan, forest) for p, q in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]
            waiting = batch.slice(first[-1])
            yield packed(name[0][first[:-1]], out)
        if waiting is not None:
            yield packed(waiting.column("key").to_numpy()[:1], [found(waiting, plan, forest)])

    out = stored(held.repartition("key", "u", "v").sortWithinPartitions("key", "u", "v").mapInArrow(lean(run), "key long, a long, b long"))
    free(many)
    return out


def packed(keys: np.ndarray, parts: list[np.ndarray]) -> pa.RecordBatch:
    both = np.concatenate([np.zeros((0, 2), np.int64), *parts])
    key = np.repeat(keys, [len(x) for x in parts])
    return pa.RecordBatch.from_arrays([pa.array(key), pa.array(both[:, 0]), pa.array(both[:, 1])], names=["key", "a", "b"])


def found(group: pa.RecordBatch, plan: Schemes, forest: bool) -> np.ndarray:
    """The pairs of one group that may be linked, or a forest of them; nodes of the group's commonest component are only compared with those of others."""
    node, root, n, block = (group.column(c).to_numpy() for c in ("node", "root", "n", "block"))
    lower = group.column("lower").to_numpy(zero_copy_only=False)
    kinds, at, count = np.unique(root, return_inverse=True, return_counts=True)
    if len(kinds) < 2 or not lower.any():
        return np.zeros((0, 2), np.int64)
    bits = np.frombuffer(b"".join(group.column("sketch").to_pylist()), np.uint64).reshape(len(node), -1)
    n = n.astype(np.int64)
    apart = group.column("u")[0].as_py() != group.column("v")[0].as_py()
    rest = np.flatnonzero(at != count.argmax())
    step, out = max(1, (1 << 22) // max(1, bits.size)), []
    for k in range(0, len(rest), step):
        i = rest[k : k + step]
        ok = (root[i][:, None] != root[None, :]) & (lower[i][:, None] | lower[None, :])
        if apart:
            ok &= block[i][:, None] != block[None, :]
        least, most = np.minimum(n[i][:, None], n[None, :]), np.maximum(n[i][:, None], n[None, :])
        ok &= 100 * least >= plan.percent * most
        apart_bits = np.bitwise_count(bits[i][:, None, :] ^ bits[None, :, :]).sum(2, dtype=np.int64)
        ok &= apart_bits <= plan.apart(least, most)
        x, y = np.nonzero(ok)
        out.append(np.column_stack([i[x], y, 1_000_000 * apart_bits[x, y] // (least + most)[x, y]]))
    pairs = np.concatenate([np.zeros((0, 3), np.int64), *out])
    pairs = closest_forest(pairs, at) if forest else pairs
    one, two = node[pairs[:, 0]], node[pairs[:, 1]]
    return np.unique(np.column_stack([np.minimum(one, two), np.maximum(one, two)]), axis=0)


def closest_forest(pairs: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Rows of ``pairs`` (two members, distance) that connect all labels which the pairs connect, without circles.

    Each turn every label takes its closest pair that leads to another label, and labels so joined become one.
    """
    pairs = pairs[np.argsort(pairs[:, 2], kind="stable")]
    label, taken = label.copy(), []
    while len(pairs := pairs[label[pairs[:, 0]] != label[pairs[:, 1]]]):
        ends = np.column_stack([label[pairs[:, 0]], label[pairs[:, 1]]]).ravel()
        best = np.unique(np.unique(ends, return_index=True)[1] // 2)
        parent = np.arange(label.max() + 1)
        for row in best.tolist():
            p, q = (top(parent, label[m]) for m in pairs[row, :2])
            if p != q:
                parent[max(p, q)] = min(p, q)
                taken.append(pairs[row])
        label = np.array([top(parent, m) for m in range(len(parent))])[label]
    return np.array(taken, np.int64).reshape(-1, 3)


def top(parent: np.ndarray, member: int) -> int:
    while parent[member] != member:
        parent[member] = parent[parent[member]]
        member = parent[member]
    return member


def link_nodes(docs: DataFrame, text_column: str, width: int, percent: int) -> DataFrame:
    """``node, root`` of all nodes with a link. Tables are deleted as soon as what reads them is stored."""
    rows = keyed(docs, text_column, width, percent)
    rows = stored(shared_keys(rows.repartition("key")))
    texts = stored(texts_of(docs, rows.select("node").distinct(), text_column, width))
    roots, sketches, held, tests = None, None, [rows], []
    last = PIVOT_ROUNDS + FOREST_ROUNDS
    for turn in range(last + 1):
        rows = unresolved(rows, roots)
        free(*held)
        held = [rows]
        if not rows.limit(1).count():
            break
        if turn < PIVOT_ROUNDS:
            pairs = pivot_pairs(rows, percent, turn)
        else:
            if sketches is None:
                sketches = stored(sketched(texts, rows.select("node").distinct(), width, percent))
            pairs = close_pairs(rows, sketches, percent, forest=turn < last)
            rows = rows.join(pairs.select("key").distinct(), "key", "left_semi")  # components only grow: other keys never get a pair
        held.append(pairs)
        pairs = pairs.select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y"), "a", "b")
        if tests:
            pairs = pairs.join(united(tests).select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y")), ["x", "y"], "left_anti")
        tests.append(verified(stored(pairs.dropDuplicates(["x", "y"]).select("a", "b")), texts, width, percent))
        older, roots = roots, components(united(tests).where("linked").select("a", "b"))
        free(*([older] if older else []))
    out = roots if roots is not None else rows.select("node", F.col("node").alias("root")).limit(0)
    free(texts, *tests, *([sketches] if sketches else []), *(held if roots is not None else []))
    return out


def united(tables: list[DataFrame]) -> DataFrame:
    return functools.reduce(DataFrame.unionByName, tables)


def link_documents(docs: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", width: int = 4, percent: int = 85) -> DataFrame:
    """``doc_id, n_shingles, component_id``: the least id reachable over links of 100 * intersection >= percent * union.

    Sets are of distinct shingles of ``width`` words; a text with fewer words is one shingle. Null, empty and wordless
    texts have no shingles, are linked with nothing and are components of their own; repeated rows each keep a row;
    other columns are not read; an empty table has no rows. Shingles are compared as 64-bit hashes, sets as pairs of them.
    """
    own = stored(named(docs, id_column, text_column, width))
    roots = link_nodes(docs, text_column, width, percent)
    least = own.where("n > 0").groupBy("n", "node", "twin").agg(F.min("doc_id").alias("least")).join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    whole = least.groupBy("root").agg(F.min("least").alias("component_id"))
    ids = least.join(whole, "root").select("node", "twin", F.col("n").alias("held"), "component_id")
    found = own.join(ids, (own["node"] == ids["node"]) & (own["twin"] == ids["twin"]) & (own["n"] == ids["held"]), "left")
    return found.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", **options) -> DataFrame:
    """One document of each component, with all its columns: the least id (a null one last), then text hash, then hash of the row.

    Rows are told apart by id and text, so a repeated id loses only the texts that are copies. Texts without shingles all stay.
    """
    number = F.xxhash64(F.coalesce(F.col(text_column), F.lit("")))
    rows = docs.select(F.struct(F.col(id_column).isNull().alias("unnamed"), F.col(id_column).alias("id"), number.alias("hash")).alias("doc_id"), F.col(text_column).alias("body"))
    links = link_documents(rows, text_column="body", **options).where("n_shingles > 0")
    chosen = F.col("doc_id").eqNullSafe(F.col("component_id"))
    keys = links.groupBy("doc_id", "component_id").agg(F.count("*").alias("n")).where(~chosen | (F.col("n") > 1))
    keys = stored(keys.select(F.col("doc_id.id").alias("id"), F.col("doc_id.hash").alias("hash"), chosen.alias("chosen")))
    same = lambda key: docs[id_column].eqNullSafe(key["id"]) & (F.xxhash64(F.coalesce(docs[text_column], F.lit(""))) == key["hash"])
    gone = bounded(keys)  # as long as it is small, texts are not shuffled
    out = docs.join(gone, same(gone), "left_anti")
    repeated = keys.where("chosen")
    if repeated.limit(1).count():
        order = Window.partitionBy(F.col(id_column), number).orderBy(F.xxhash64(*docs.columns))
        held = docs.join(repeated, same(repeated), "left_semi").select(F.struct(*docs.columns).alias("row"), F.row_number().over(order).alias("nth")).where("nth <= 1")
        out = out.unionByName(held.select("row.*"))
    return out
