"""Removal of repeated byte strings by bucket-pointer refinement over a sparse suffix array.

Which suffixes share their first ``width`` bytes is what the refinement of suffix buckets finds, and no more is needed.
Each position points to a bucket: that of the q-gram with the least fingerprint within its next ``width`` bytes, so equal
strings point to equal buckets at equal offsets, and a few positions in a hundred carry the buckets of all. Rounds refine:
a bucket with one member settles all positions that point to it (no repeat); a bucket whose members agree on every offset
that its pointers reach settles them, too (repeats). Others are split by the fingerprints at later offsets, first for
runs of 16 positions, then for single ones, and a settled bucket's update is reused by whatever points to it. A second
depth reuses the first: a string of ``width`` bytes can repeat only where every shorter string in it does.
Buckets and spans have fingerprints of different bases and symbol values, 64 bits each, so two different strings that share
a q-gram pass for equal with a chance of 2^-64. That holds for texts that were not made to collide.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.llm.common import BYTE_VALUE, Rolling, free, lean, mix, split_mix, steps, stored, text_bytes

#: Bytes that one vectorised step of the search works on: some hundred bytes of arrays for each of them, in every task.
STEP_BYTES = 1 << 18
#: Positions of a run in the second round, and the q-gram's share of the width.
RUN, Q_SHARE = 16, 0.32
#: Bytes that a passage of over 50 words has at least: so many short words and their blanks.
PASSAGE_BYTES = 200
OTHER_VALUE = split_mix(256, 71)


class Other(Rolling):
    """Fingerprints of another base."""

    BASE = 0xD6E8FEB86659FD93 | 1
    _up = np.ones(1, np.uint64)
    _down = np.ones(1, np.uint64)


def least_ahead(h: np.ndarray, reach: int) -> np.ndarray:
    """The least of h[i : i + reach] for every i that has so many."""
    n = len(h) - reach + 1
    if n <= 0:
        return h[:0]
    padded = np.full(-(-len(h) // reach) * reach, np.iinfo(np.uint64).max, np.uint64)
    padded[: len(h)] = h
    block = padded.reshape(-1, reach)
    before = np.minimum.accumulate(block, 1).ravel()
    after = np.minimum.accumulate(block[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(after[:n], before[reach - 1 : reach - 1 + n])


def pointers(data: np.ndarray, offsets: np.ndarray, width: int, q: int, allowed: np.ndarray | None = None) -> tuple[np.ndarray, ...]:
    """Runs of positions with one pointer: row, first position, positions, the q-gram's offset from the first, bucket and span fingerprints.

    A position starts a whole string of ``width`` bytes within its text, and is an ``allowed`` one. It points to the leftmost
    q-gram of least fingerprint in that string, which the string's bytes alone decide. Holds for at most 2^24 bytes at a time.
    """
    gram = mix(Rolling(BYTE_VALUE[data]).windows(q))
    place = np.uint64((1 << 24) - 1)
    best = (least_ahead((gram & ~place) | np.arange(len(gram), dtype=np.uint64), width - q + 1) & place).astype(np.int64)
    whole = np.arange(len(best)) + width <= np.repeat(offsets[1:], np.diff(offsets))[: len(best)]
    if allowed is not None:
        whole &= allowed[: len(best)]
    new = np.concatenate([[True], best[1:] != best[:-1]])
    first = np.flatnonzero(whole & (new | ~np.concatenate([[False], whole[:-1]])))
    last = np.flatnonzero(whole & (np.concatenate([new[1:], [True]]) | ~np.concatenate([whole[1:], [False]])))
    row = np.searchsorted(offsets, first, "right") - 1
    ahead, count = best[first] - first, last - first + 1
    shape = mix((count.astype(np.uint64) << np.uint64(32)) + ahead.astype(np.uint64))
    span = mix(Other(OTHER_VALUE[data]).of(first, last + width) ^ shape)
    return row, first - offsets[row], count, ahead, gram[best[first]], span


def chunks(offsets: np.ndarray, width: int, budget: int = STEP_BYTES) -> Iterator[tuple[int, int, int]]:
    """Steps over rows, and over the parts of a text longer than two steps, which overlap by width - 1 bytes: first row, byte from, byte to."""
    for i, j in steps(offsets, budget):
        low, high = int(offsets[i]), int(offsets[j])
        while high - low > 2 * budget:
            yield i, low, low + budget + width - 1
            low += budget
        yield i, low, high


PLACE = "a long, b long"  # a row's key: two fingerprints of id and text, equal for repeated rows alone


def compressed(docs: DataFrame, id_column: str, text_column: str, keep: list[str]) -> DataFrame:
    """Rows (a, b, doc_id, kept..., z, size): texts as zstd bytes, which later joins move."""
    body = keyed(docs, id_column, text_column, keep)
    names = [x for x in body.columns if x != "body"]
    kinds = ", ".join(f"`{x}` {body.schema[x].dataType.simpleString()}" for x in names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = [x.as_buffer() for x in batch.column("body").cast(pa.binary())]
            yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in names), pa.array([pa.compress(x, codec="zstd", asbytes=True) for x in raw], pa.binary()), pa.array([x.size for x in raw], pa.int64())], names=[*names, "z", "size"])

    return body.mapInArrow(lean(run), f"{kinds}, z binary, size long")


def keyed(docs: DataFrame, id_column: str, text_column: str, keep: list[str]) -> DataFrame:
    body = docs.select(F.col(id_column).alias("doc_id"), *(F.col(x).alias(f"kept_{x}") for x in keep), F.coalesce(F.col(text_column), F.lit("")).alias("body"))
    return body.withColumns({"a": F.xxhash64("doc_id", "body"), "b": F.xxhash64(F.lit(7), "body", "doc_id")})


RUNS = f"{PLACE}, first long, count int, ahead int, bucket long, span long"


def runs_of(batch: pa.RecordBatch, data: np.ndarray, offsets: np.ndarray, width: int, q: int, allowed: np.ndarray | None = None, step: int = STEP_BYTES) -> Iterator[pa.RecordBatch]:
    """The runs of a batch's texts, given as their bytes and offsets."""
    for i, low, high in chunks(offsets, width, step):
        j = int(np.searchsorted(offsets, high, "left"))
        at = np.clip(offsets[i : j + 1], low, high) - low
        row, first, count, ahead, bucket, span = pointers(data[low:high], at, width, q, None if allowed is None else allowed[low:high])
        shift = np.maximum(low - offsets[i : j + 1], 0)[row]
        take = pa.array(row + i)
        yield pa.RecordBatch.from_arrays([batch.column("a").take(take), batch.column("b").take(take), pa.array(first + shift, pa.int64()), pa.array(count, pa.int32()), pa.array(ahead, pa.int32()), pa.array(bucket.view(np.int64)), pa.array(span.view(np.int64))], names=["a", "b", "first", "count", "ahead", "bucket", "span"])


def first_round(docs: DataFrame, id_column: str, text_column: str, width: int, q: int, step: int) -> DataFrame:
    """A row for each run of positions with one pointer."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from runs_of(batch, *text_bytes(batch.column("body")), width, q, step=step)

    return keyed(docs, id_column, text_column, []).select("a", "b", "body").mapInArrow(lean(run), RUNS)


def covered(first: np.ndarray, stop: np.ndarray, size: int) -> np.ndarray:
    """Which of ``size`` positions lie in any [first, stop)."""
    change = np.zeros(size + 1, np.int32)
    np.add.at(change, first, 1)
    np.add.at(change, stop, -1)
    return np.cumsum(change)[:-1] > 0


def all_ahead(held: np.ndarray, reach: int) -> np.ndarray:
    """Where ``reach`` consecutive values are all true."""
    total = np.concatenate([[0], np.cumsum(held)])
    out = np.zeros(len(held), bool)
    if len(held) >= reach:
        out[: len(held) - reach + 1] = total[reach:] - total[:-reach] == reach
    return out


def deeper_round(rows: DataFrame, narrow: int, width: int, q: int, step: int) -> DataFrame:
    """The first round of a greater width over rows (a, b, z, size, runs): only positions from which all strings of ``narrow`` bytes repeat as far as ``width`` reaches."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.concatenate([[0], np.cumsum(batch.column("size").to_numpy())])
            for i, j in steps(sizes, STEP_BYTES):
                own = batch.slice(i, j - i)
                data = np.frombuffer(b"".join([unpack(z, size) for z, size in zip(own.column("z"), own.column("size"), strict=True)]), np.uint8)
                offsets = sizes[i : j + 1] - sizes[i]
                runs = own.column("runs")
                first = runs.flatten().field("first").to_numpy() + np.repeat(offsets[:-1], np.diff(runs.offsets.to_numpy()))
                again = covered(first, first + runs.flatten().field("count").to_numpy(), len(data))
                yield from runs_of(own, data, offsets, width, q, all_ahead(again, width - narrow + 1), step)

    return rows.select("a", "b", "z", "size", "runs").mapInArrow(lean(run), RUNS)


def contexts(open_runs: DataFrame, texts: DataFrame, width: int) -> DataFrame:
    """The bytes that the strings of each open run cover, beside the run.

    Equal rows give a run more than once; each such run has been found to repeat before, so its weight does not matter.
    """
    names = ["first", "count", "ahead", "weight"]
    listed = open_runs.groupBy("a", "b").agg(F.collect_set(F.struct(*names)).alias("runs"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = None
        for batch in batches:
            keys = list(zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True))
            for k, key in enumerate(keys):
                if key == before:
                    continue
                before = key
                text = unpack(batch.column("z")[k], batch.column("size")[k])
                runs = batch.column("runs")[k].values
                first, count = (runs.field(x).to_numpy() for x in ("first", "count"))
                held = [text[s:e] for s, e in zip(first.tolist(), (first + count - 1 + width).tolist(), strict=True)]
                same = pa.array(np.full(len(runs), k))
                yield pa.RecordBatch.from_arrays([batch.column("a").take(same), batch.column("b").take(same), *(runs.field(x) for x in names), pa.array(held, pa.binary())], names=["a", "b", *names, "bytes"])

    joined = listed.join(texts.select("a", "b", "z", "size"), ["a", "b"])
    return joined.mapInArrow(lean(run), f"{PLACE}, first long, count int, ahead int, weight int, bytes binary")


def unpack(z: pa.Scalar, size: pa.Scalar) -> bytes:
    return pa.decompress(z.as_buffer(), size.as_py(), codec="zstd", asbytes=True) if size.as_py() else b""


def prints(data: np.ndarray) -> tuple[Rolling, Rolling]:
    return Rolling(BYTE_VALUE[data]), Other(OTHER_VALUE[data])


def spread(n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows repeated n times each, and the number of each repetition within its row."""
    row = np.repeat(np.arange(len(n)), n)
    return row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)


def second_round(runs: DataFrame, width: int) -> DataFrame:
    """Open runs in cells of RUN offsets to their q-gram: the bytes common to a cell's strings name its bucket, all its bytes the span."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column("bytes"))
            for i, j in steps(offsets, STEP_BYTES):
                own, at = batch.slice(i, j - i), offsets[i : j + 1] - offsets[i]
                one, two = prints(data[offsets[i] : offsets[j]])
                count, ahead = (own.column(x).to_numpy().astype(np.int64) for x in ("count", "ahead"))
                low = (ahead - count + 1) // RUN
                row, nth = spread(ahead // RUN + 1 - low)
                cell, count, ahead, at = low[row] + nth, count[row], ahead[row], at[row]
                most, least = np.minimum(cell * RUN + RUN - 1, ahead), np.maximum(cell * RUN, ahead - count + 1)
                core, core_end = at + ahead - cell * RUN, at + ahead - cell * RUN - RUN + 1 + width
                cell_key = mix(cell.astype(np.uint64) + np.uint64(9))
                shape = mix((most.astype(np.uint64) << np.uint64(32)) + least.astype(np.uint64))
                h, g = mix(one.of(core, core_end) ^ cell_key), mix(two.of(core, core_end) ^ cell_key)
                span = mix(two.of(at + ahead - most, at + ahead - least + width) ^ shape)
                skip, take = ahead - most, pa.array(row)
                run_first = own.column("first").take(take)
                yield pa.RecordBatch.from_arrays([own.column("a").take(take), own.column("b").take(take), pa.array(run_first.to_numpy() + skip), pa.array(most - least + 1, pa.int32()), pa.array(skip, pa.int32()), own.column("weight").take(take), *(pa.array(x.view(np.int64)) for x in (h, g, span)), run_first], names=["a", "b", "first", "count", "skip", "weight", "h", "g", "span", "run"])

    return runs.mapInArrow(lean(run), f"{PLACE}, first long, count int, skip int, weight int, h long, g long, span long, run long")


def third_round(cells: DataFrame, runs: DataFrame, width: int) -> DataFrame:
    """Every position of the cells still open, by the fingerprints of its whole string."""
    listed = cells.groupBy("a", "b", "run").agg(F.collect_list(F.struct("skip", "count", "weight")).alias("cells"))
    joined = listed.join(runs.select("a", "b", F.col("first").alias("run"), "bytes"), ["a", "b", "run"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_bytes(batch.column("bytes"))
            for i, j in steps(offsets, STEP_BYTES):
                own, at = batch.slice(i, j - i), offsets[i : j + 1] - offsets[i]
                one, two = prints(data[offsets[i] : offsets[j]])
                cells = own.column("cells")
                held, owner = cells.flatten(), np.repeat(np.arange(j - i), np.diff(cells.offsets.to_numpy()))
                cell, nth = spread(held.field("count").to_numpy())
                skip, owner = held.field("skip").to_numpy()[cell] + nth, owner[cell]
                start, take = at[owner] + skip, pa.array(owner)
                h, g = mix(one.of(start, start + width)), mix(two.of(start, start + width))
                yield pa.RecordBatch.from_arrays([own.column("a").take(take), own.column("b").take(take), pa.array(own.column("run").to_numpy()[owner] + skip), held.field("weight").take(pa.array(cell)), pa.array(h.view(np.int64)), pa.array(g.view(np.int64))], names=["a", "b", "first", "weight", "h", "g"])

    return joined.mapInArrow(lean(run), f"{PLACE}, first long, weight int, h long, g long")


def judged(rows: DataFrame, bucket: list[str], weight) -> tuple[DataFrame, DataFrame]:
    """Of stored rows, which are deleted, those of buckets with two members or more: those that repeat, and those whose bucket must be split further.

    Buckets are summed by task before they are shuffled, so one that a third of all rows are in is one row a task; a bucket
    whose spans are all alike is settled by that sum. Of equal spans in other buckets one member goes on, with weight 2. The
    sums are stored, so a join with them has an exchange on either side and Spark can split a large bucket.
    """
    whole = rows.groupBy(*bucket).agg(F.sum(weight).alias("members"), F.min("span").alias("low"), F.max("span").alias("high")).where("members > 1")
    whole = stored(whole.select(*bucket, (F.col("low") == F.col("high")).alias("alike")))
    narrow = {x: F.when(~F.col("alike"), F.col(x)) for x in [*bucket, "span"]}
    shared = stored(rows.join(whole, bucket).withColumns(narrow))
    free(rows, whole)
    mixed = shared.where("not alike").drop("alike").withColumns({"member": F.xxhash64("a", "b", "first"), "own": weight})
    spans = stored(mixed.groupBy(*bucket, "span").agg(F.sum("own").alias("alike"), F.min("member").alias("stands")))
    told = stored(mixed.join(spans, [*bucket, "span"]).withColumns({"repeats": F.col("alike") > 1, "stands": F.col("stands") == F.col("member")}).drop("member", "own", "alike"))
    free(spans)
    open_rows = told.where("stands or not repeats").withColumn("weight", F.when(F.col("repeats"), 2).otherwise(1))
    return shared.where("alike").drop("alike").unionByName(told.where("repeats").drop("repeats", "stands")), open_rows


PLACES = ["a", "b", "first", "count"]


def refined(runs: DataFrame, texts: DataFrame, width: int) -> DataFrame:
    """Positions of first-round runs whose string of ``width`` bytes also starts elsewhere, as runs (a, b, first, count)."""
    found, open_runs = judged(runs, ["bucket"], F.lit(1))
    held = stored(contexts(open_runs, texts, width))
    more, open_cells = judged(stored(second_round(held, width)), ["h", "g"], F.col("weight"))
    places = stored(third_round(open_cells, held, width))
    free(held)
    last = places.where("weight = 1").join(places.groupBy("h", "g").agg(F.sum("weight").alias("n")).where("n > 1"), ["h", "g"])
    return found.select(*PLACES).unionByName(more.where("weight = 1").select(*PLACES)).unionByName(last.select("a", "b", "first", F.lit(1).alias("count")))


def by_text(found: DataFrame) -> DataFrame:
    return found.groupBy("a", "b").agg(F.collect_set(F.struct("first", "count")).alias("runs"))


def mask(runs: pa.Scalar, size: int, width: int) -> np.ndarray:
    """Which bytes of a text its repeating strings cover."""
    if not runs.is_valid or not len(runs):
        return np.zeros(size, bool)
    first, count = (runs.values.field(x).to_numpy() for x in ("first", "count"))
    return covered(first, first + count - 1 + width, size)


def outcome(text: bytes, gone: np.ndarray, with_text: bool) -> tuple[int, int, int, str, str]:
    """n_bytes, n_removed, n_spans, the digest of what is left and, if asked for, what is left."""
    rest = np.frombuffer(text, np.uint8)[~gone].tobytes() if gone.any() else text
    spans = int(gone[0]) + int(np.sum(gone[1:] & ~gone[:-1])) if len(gone) else 0
    return len(text), int(gone.sum()), spans, hashlib.sha256(rest).hexdigest(), rest.decode("utf-8", "ignore") if with_text else ""


OUTCOME = {"n_bytes": pa.int64(), "n_removed": pa.int64(), "n_spans": pa.int64(), "kept_sha256": pa.string(), "rest_text": pa.string()}


def remove_repeats(docs: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", width: int = 400, keep: list[str] | None = None, with_text: bool = False, passage: int | None = None, step: int = STEP_BYTES) -> DataFrame:
    """Each byte covered by a string of ``width`` bytes that also starts anywhere else in ``docs`` is removed, all its copies alike.

    Gives ``doc_id, n_bytes, n_removed, n_spans, kept_sha256``, the columns of ``keep`` as ``kept_<name>`` and, if asked
    for, ``rest_text`` (without the rest of a character that was cut) and ``n_shared``: the bytes covered by strings of ``passage``
    bytes, fewer than ``width``, that also start elsewhere. They stay in the text; the search for longer strings starts from them.
    Strings never cross rows; overlaps count; what repeats is judged on the input. Null is empty;
    texts under ``width`` bytes stay whole; repeated rows are copies of one another and each keep a row; other columns are
    not read; an empty table gives no rows. A text longer than two steps
    of ``step`` bytes is searched in overlapping parts.
    """
    if passage is not None and not 1 < passage < width:
        raise ValueError("passage must be less than width")
    texts = compressed(docs, id_column, text_column, keep or [])
    names = ["doc_id", *(f"kept_{x}" for x in keep or [])]
    least = passage or width
    runs = stored(first_round(docs, id_column, text_column, least, int(least * Q_SHARE), step))
    joined = texts.join(by_text(refined(runs, texts, least)), ["a", "b"], "left")
    if not passage:
        return ended(joined.select(*names, "z", "size", "runs"), names, width, with_text)
    # texts that are short of a string of `width` bytes are done; the others are searched again
    first = stored(parted(joined, names, passage, width, with_text))
    kinds = [*names, *list(OUTCOME)[: 5 if with_text else 4], "n_shared"]
    rest = first.where("z is not null")
    deeper = stored(deeper_round(rest, passage, width, int(width * Q_SHARE), step))
    again = rest.select("a", "b", *names, "z", "size", "n_shared").join(by_text(refined(deeper, rest, width)), ["a", "b"], "left")
    return first.where("z is null").select(*kinds).unionByName(ended(again.drop("a", "b"), [*names, "n_shared"], width, with_text).select(*kinds))


def ended(rows: DataFrame, names: list[str], width: int, with_text: bool) -> DataFrame:
    """The result of rows (names..., z, size, runs)."""
    more = dict(list(OUTCOME.items())[: 5 if with_text else 4])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for z, size, runs in zip(batch.column("z"), batch.column("size"), batch.column("runs"), strict=True):
                text = unpack(z, size)
                out.append(outcome(text, mask(runs, len(text), width), with_text))
            values = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in names), *(pa.array(v, kind) for v, kind in zip(values, more.values(), strict=False))], names=[*names, *more])

    kinds = ", ".join(f"`{x}` {rows.schema[x].dataType.simpleString()}" for x in names)
    return rows.mapInArrow(lean(run), f"{kinds}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", rest_text string" * with_text)


def parted(rows: DataFrame, names: list[str], passage: int, width: int, with_text: bool) -> DataFrame:
    """Rows (a, b, names..., z, size, runs) with ``n_shared``: texts without a candidate of ``width`` bytes with their result, others with ``z`` and ``runs``."""
    more = dict(list(OUTCOME.items())[: 5 if with_text else 4])
    held = ["a", "b", *names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out, shared, goes_on = [], [], []
            for z, size, runs in zip(batch.column("z"), batch.column("size"), batch.column("runs"), strict=True):
                size, again, n = size.as_py(), False, 0
                if runs.is_valid and len(runs):
                    first, count = (runs.values.field(x).to_numpy() for x in ("first", "count"))
                    n = int(mask(runs, size, passage).sum())
                    again = bool(all_ahead(covered(first, first + count, size), width - passage + 1).any())
                shared.append(n)
                goes_on.append(again)
                out.append((None,) * 5 if again else outcome(unpack(z, pa.scalar(size)), np.zeros(size, bool), with_text))
            values, stop = list(zip(*out, strict=True)) or [()] * 5, pa.array([not x for x in goes_on], pa.bool_())
            blank = [pa.compute.if_else(stop, pa.scalar(None, batch.column(x).type), batch.column(x)) for x in ("z", "runs")]
            yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in held), *(pa.array(v, kind) for v, kind in zip(values, more.values(), strict=False)), pa.array(shared, pa.int64()), blank[0], batch.column("size"), blank[1]], names=[*held, *more, "n_shared", "z", "size", "runs"])

    kinds = ", ".join(f"`{x}` {rows.schema[x].dataType.simpleString()}" for x in held)
    return rows.select(*held, "z", "size", "runs").mapInArrow(lean(run), f"{kinds}, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", rest_text string" * with_text + ", n_shared long, z binary, size long, runs array<struct<first: bigint, count: int>>")


def dedup_documents(docs: DataFrame, *, text_column: str = "text", **options) -> DataFrame:
    """The documents with repeated strings taken out of their text, all columns kept; a character that a removal cuts goes whole. A null text comes back empty."""
    columns = docs.columns
    done = remove_repeats(docs, text_column=text_column, keep=[x for x in columns if x != text_column], with_text=True, **options)
    return done.select(*(F.col("rest_text" if x == text_column else f"kept_{x}").alias(x) for x in columns))
