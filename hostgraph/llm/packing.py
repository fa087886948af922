"""Packing of tokenized documents into sequences: large-item matching, then best fit, planned on lengths alone.

Lengths are whole numbers up to the capacity, so how many pieces there are of each length says all that a plan needs.
The plan is made on that histogram, never on rows: its size is bounded by the capacity. Pieces then take their place
in it by their rank among the pieces of their length, which salted windows give without one task for a common length.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hostgraph.llm.bpe import encoder
from hostgraph.llm.common import lean, steps, stored, text_bytes

#: Pieces that one task ranks at most on average, and the least number of tasks that share a length.
RANKED, SALTS = 1 << 20, 64


class Plan:
    """Which ranks of each length go to which sequences, at which offset."""

    def __init__(self, histogram: dict[int, int], capacity: int):
        self.capacity, self.sequences = capacity, 0
        self.left = {length: n for length, n in histogram.items() if n > 0}
        self.ranks: dict[int, int] = defaultdict(int)
        #: (length, first rank, last rank + 1, first sequence, offset): consecutive ranks in consecutive sequences
        self.places: list[tuple[int, int, int, int, int]] = []
        #: by gap: [first sequence, sequences]; and the gaps that have any, in order
        self.open: dict[int, list[list[int]]] = defaultdict(list)
        self.gaps: list[int] = []
        self.match_large()
        self.fill_small()

    def take(self, length: int, n: int, sequence: int, offset: int) -> None:
        rank = self.ranks[length]
        self.places.append((length, rank, rank + n, sequence, offset))
        self.ranks[length] = rank + n
        self.left[length] -= n

    def leave(self, gap: int, sequence: int, n: int) -> None:
        if gap > 0 and n > 0:
            if not self.open[gap]:
                insort(self.gaps, gap)
            self.open[gap].append([sequence, n])

    def match_large(self) -> None:
        """Pieces over a third of the capacity, of which no three share a sequence: the longest takes the longest that fits beside it."""
        third = self.capacity // 3
        for length in sorted((x for x in self.left if x > third), reverse=True):
            while n := self.left[length]:
                mates = [x for x in self.left if third < x <= self.capacity - length and self.left[x] and (x != length or n > 1)]
                mate = max(mates, default=0)
                pairs = n if not mate else n // 2 if mate == length else min(n, self.left[mate])
                first, self.sequences = self.sequences, self.sequences + pairs
                self.take(length, pairs, first, 0)
                if mate:
                    self.take(mate, pairs, first, length)
                self.leave(self.capacity - length - mate, first, pairs)

    def fill_small(self) -> None:
        """The rest, longest first, each into the smallest gap that holds it."""
        for length in sorted((x for x in self.left if x <= self.capacity // 3), reverse=True):
            while n := self.left[length]:
                at = bisect_left(self.gaps, length)
                if at < len(self.gaps):
                    gap = self.gaps[at]
                    held = self.open[gap]
                    first, there = held.pop()
                    if not held:
                        self.gaps.pop(at)
                else:
                    gap, first, there = self.capacity, self.sequences, -(-n // (self.capacity // length))
                    self.sequences += there
                copies = gap // length  # the gap that is left is the smallest that holds the next piece, too
                full = min(there, n // copies)
                for k in range(copies if full else 0):
                    self.take(length, full, first, self.capacity - gap + k * length)
                self.leave(gap - copies * length, first, full)
                if full < there:
                    more = self.left[length]
                    for k in range(more):
                        self.take(length, 1, first + full, self.capacity - gap + k * length)
                    self.leave(gap - more * length, first + full, 1 if more else 0)
                    rest = full + (1 if more else 0)
                    self.leave(gap, first + rest, there - rest)


def pieces_of(n: int, capacity: int) -> list[tuple[int, int, int]]:
    """Piece, start and length of a document of n ids; only the first piece of a cut document may be shorter."""
    if n <= capacity:
        return [(0, 0, n)]
    count = -(-n // capacity)
    first = n - capacity * (count - 1)
    return [(k, 0 if not k else first + (k - 1) * capacity, capacity if k else first) for k in range(count)]


def tokenized(docs: DataFrame, path: str, end_id: int, id_column: str, text_column: str, capacity: int, with_ids: bool) -> DataFrame:
    """One row a piece: ``doc_id, piece, start, length, ids_crc32`` and, if asked for, ``ids`` as unsigned 32-bit numbers."""
    body = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("body"))
    kind = body.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(path)
        for batch in batches:
            _, offsets = text_bytes(batch.column("body"))
            for i, j in steps(offsets):
                ids, at = own.encode([x or "" for x in batch.column("body").slice(i, j - i).to_pylist()])
                row, out, coded = [], [], []
                for k in range(j - i):
                    own_ids = np.append(ids[at[k] : at[k + 1]], np.uint32(end_id)).astype("<u4")
                    for piece, start, length in pieces_of(len(own_ids), capacity):
                        part = own_ids[start : start + length]
                        row.append(k)
                        out.append((piece, start, length, zlib.crc32(part.tobytes())))
                        if with_ids:
                            coded.append(part.tobytes())
                columns = np.array(out, np.int64).reshape(-1, 4)
                arrays = [batch.column("doc_id").slice(i, j - i).take(pa.array(row, pa.int64())), pa.array(columns[:, 0], pa.int32()), *(pa.array(columns[:, c]) for c in (1, 2, 3))]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                yield pa.RecordBatch.from_arrays(arrays + [pa.array(coded, pa.binary())] * with_ids, names=names + ["ids"] * with_ids)

    return body.mapInArrow(lean(run, "encoder"), f"doc_id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids)


def ranked(pieces: DataFrame, salts: int) -> DataFrame:
    """Adds ``nth``: the rank from 0 of a piece among those of its length. A common length is ranked in ``salts`` tasks whose sizes are added up."""
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(salts)))
    own = Window.partitionBy("length", "salt").orderBy("doc_id", "piece", "ids_crc32")
    counts = salted.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = counts.select("length", "salt", (F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n")).alias("before"))
    return salted.withColumn("own", F.row_number().over(own) - 1).join(before, ["length", "salt"]).withColumn("nth", F.col("before") + F.col("own")).drop("salt", "own", "before")


def pack(docs: DataFrame, path: str, *, end_id: int = 2, capacity: int = 1024, id_column: str = "doc_id", text_column: str = "text", with_ids: bool = False) -> DataFrame:
    """A place for every piece of every document: ``doc_id, piece, start, length, ids_crc32, sequence_id, offset`` (and ``ids``).

    Null and empty texts are one piece that holds the end id alone; repeated rows are documents of their own; other
    columns are not read; an empty table has no pieces. Documents longer than the capacity are cut without loss, others
    never. The driver holds a histogram of at most ``capacity`` lengths and the plan made from it. Pieces that fill a sequence
    need no plan: each takes a negative number of its own.
    """
    pieces = stored(tokenized(docs, path, end_id, id_column, text_column, capacity, with_ids))
    histogram = {r["length"]: r["n"] for r in pieces.where(F.col("length") < capacity).groupBy("length").agg(F.count("*").alias("n")).collect()}
    plan = Plan(histogram, capacity)
    spec = docs.sparkSession.sparkContext.broadcast(lookup(plan, capacity))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, low, sequence, offset = spec.value
        for batch in batches:
            nth = batch.column("nth").to_numpy()
            at = np.searchsorted(keys, batch.column("length").to_numpy() * (1 << 44) + nth, "right") - 1
            names = [x for x in batch.schema.names if x != "nth"]
            yield pa.RecordBatch.from_arrays([*(batch.column(x) for x in names), pa.array(sequence[at] + nth - low[at]), pa.array(offset[at])], names=[*names, "sequence_id", "offset"])

    order = ranked(pieces.where(F.col("length") < capacity), max(SALTS, -(-sum(histogram.values()) // RANKED)))
    columns = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", *["ids"] * with_ids]
    full = pieces.where(F.col("length") == capacity).withColumns({"sequence_id": -1 - F.monotonically_increasing_id(), "offset": F.lit(0).cast("long")})
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in order.schema if f.name != "nth")
    return order.mapInArrow(lean(place), f"{schema}, sequence_id long, offset long").select(columns).unionByName(full.select(columns))


def lookup(plan: Plan, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The plan's places by length and first rank."""
    places = np.array(sorted(plan.places), np.int64).reshape(-1, 5)
    return places[:, 0] * (1 << 44) + places[:, 1], places[:, 1], places[:, 3], places[:, 4]


def sequences(packed: DataFrame) -> DataFrame:
    """Whole sequences of ``pack(..., with_ids=True)``: ids, cumulative segment lengths and the lengths of the segments. A sequence has at most ``capacity`` pieces."""
    rows = packed.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "doc_id", "piece", "length", "ids"))).alias("parts"))
    return rows.select(
        "sequence_id",
        F.transform("parts", lambda p: p["doc_id"]).alias("doc_ids"),
        F.concat(F.array(F.lit(0).cast("long")), F.transform("parts", lambda p: p["offset"] + p["length"])).alias("cumulative"),
        F.expr("aggregate(parts, cast('' as binary), (a, p) -> concat(a, p.ids))").alias("ids"),
    )
