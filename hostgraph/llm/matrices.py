"""Token ids as matrices for training: best-fit-decreasing packing, cumulative segment lengths and restarting positions.

A task packs the pieces of a block of its rows, longest first, each into the fullest sequence that still holds it, which a
segment tree over remaining capacities finds. Pieces of one length are alike, so a block is planned on the histogram of its
lengths: a run of sequences with the same gap is filled at once, as filling them one by one would. Nothing is shuffled or
collected; a block leaves one sequence partly empty, or a few where its pieces do not fit together.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostgraph.llm.bpe import encoder
from hostgraph.llm.common import steps, text_bytes
from hostgraph.llm.packing import pieces_of

#: Sequences that one matrix has (the last of a block may have fewer), and tokens that a block is packed at.
ROWS, BLOCK_TOKENS = 32, 1 << 20
#: Matrices are numbered by task from multiples of this.
PER_TASK = 1 << 36


class CapacityTree:
    """Segment tree over remaining capacities: a node has the largest capacity below it that any sequence has, or 0."""

    def __init__(self, capacity: int):
        self.leaves = 1 << capacity.bit_length()
        self.most = [0] * (2 * self.leaves)

    def mark(self, gap: int, is_open: bool) -> None:
        at = self.leaves + gap
        self.most[at] = gap if is_open else 0
        while at > 1:
            at //= 2
            self.most[at] = max(self.most[2 * at], self.most[2 * at + 1])

    def least(self, length: int) -> int:
        """The smallest capacity there is that holds ``length``, or 0."""
        if self.most[1] < length:
            return 0
        at = 1
        while at < self.leaves:
            at = 2 * at if self.most[2 * at] >= length else 2 * at + 1
        return self.most[at]


class BestFitDecreasing:
    """Which ranks of each length go to which sequences, at which offset."""

    def __init__(self, histogram: dict[int, int], capacity: int):
        self.capacity, self.sequences = capacity, 0
        #: (length, first rank, first sequence, offset, copies): so many consecutive ranks side by side in each of consecutive sequences
        self.places: list[tuple[int, int, int, int, int]] = []
        self.tree = CapacityTree(capacity)
        #: by gap: (first sequence, sequences)
        self.open: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for length in sorted(histogram, reverse=True):
            self.place(length, histogram[length])

    def leave(self, gap: int, first: int, n: int) -> None:
        if gap and n:
            self.open[gap].append((first, n))
            self.tree.mark(gap, True)

    def place(self, length: int, n: int) -> None:
        rank = 0
        while rank < n:
            gap = self.tree.least(length)
            if gap:
                first, there = self.open[gap].pop()
                if not self.open[gap]:
                    self.tree.mark(gap, False)
            else:
                gap, first, there = self.capacity, self.sequences, -(-(n - rank) // (self.capacity // length))
                self.sequences += there
            copies, offset = gap // length, self.capacity - gap  # what is left of a gap is the smallest that holds the next piece
            full, more = divmod(min(n - rank, there * copies), copies)
            if full:
                self.places.append((length, rank, first, offset, copies))
                self.leave(gap - copies * length, first, full)
                rank += full * copies
            if more:
                self.places.append((length, rank, first + full, offset, more))
                self.leave(gap - more * length, first + full, 1)
                rank += more
            untouched = there - full - bool(more)
            self.leave(gap, first + there - untouched, untouched)


def id_type(path: str, *ids: int) -> str:
    """Little-endian type of the ids: 16 bits if the vocabulary fits, else 32."""
    return "<u2" if max(encoder(path).library.get_vocab_size() - 1, *ids) < 1 << 16 else "<u4"


class Block:
    """Pieces of some documents, until they are packed."""

    def __init__(self, capacity: int, kind: str, end_id: int):
        self.capacity, self.kind, self.end_id = capacity, kind, end_id
        self.clear()

    def clear(self) -> None:
        self.docs: list[pa.Array] = []
        self.pieces: list[np.ndarray] = []  # document's number here, piece, start, length
        self.ids: list[np.ndarray] = []
        self.held = self.tokens = 0

    def add(self, docs: pa.Array, ids: np.ndarray, at: np.ndarray) -> None:
        """Documents with their ids and n + 1 offsets; each gets the end id."""
        ids = np.insert(ids, at[1:], self.end_id).astype(self.kind)
        cuts = [(k, *piece) for k, n in enumerate((np.diff(at) + 1).tolist()) for piece in pieces_of(n, self.capacity)]
        own = np.array(cuts, np.int64).reshape(-1, 4)
        own[:, 0] += self.held
        self.docs.append(docs)
        self.pieces.append(own)
        self.ids.append(ids)
        self.held += len(docs)
        self.tokens += len(ids)

    def packed(self, rows: int, pad_id: int, number: int) -> pa.RecordBatch:
        """Matrices of the block's sequences, numbered from ``number``."""
        capacity, pieces, ids = self.capacity, np.concatenate(self.pieces), np.concatenate(self.ids)
        length = pieces[:, 3]
        order = np.argsort(length, kind="stable")
        kinds, first_of, n = np.unique(length[order], return_index=True, return_counts=True)
        nth = np.empty(len(order), np.int64)
        nth[order] = np.arange(len(order)) - np.repeat(first_of, n)
        plan = BestFitDecreasing(dict(zip(kinds.tolist(), n.tolist(), strict=True)), capacity)
        places = np.array(sorted(plan.places), np.int64)
        at = np.searchsorted(places[:, 0] * (1 << 40) + places[:, 1], length * (1 << 40) + nth, "right") - 1
        beyond, beside = np.divmod(nth - places[at, 1], places[at, 4])
        sequence, offset = places[at, 2] + beyond, places[at, 3] + beside * length
        within = np.arange(len(ids)) - np.repeat(np.cumsum(length) - length, length)
        where = np.repeat(sequence * capacity + offset, length) + within
        out, positions = np.full(plan.sequences * capacity, pad_id, self.kind), np.zeros(plan.sequences * capacity, "<u2" if capacity <= 1 << 16 else "<u4")
        out[where] = ids
        positions[where] = within
        order = np.lexsort((offset, sequence))
        pieces, sequence, offset = pieces[order], sequence[order], offset[order]
        edges = np.append(np.arange(0, plan.sequences, rows), plan.sequences)
        bounds = np.searchsorted(sequence, np.arange(plan.sequences + 1))

        def lists(values: pa.Array, inner: np.ndarray) -> pa.Array:
            return pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.ListArray.from_arrays(pa.array(inner, pa.int32()), values))

        parts = list(zip((edges[:-1] * capacity).tolist(), (edges[1:] * capacity).tolist(), strict=True))
        n = len(parts)
        names = pa.chunked_array(self.docs).combine_chunks().take(pa.array(pieces[:, 0]))
        cumulative = pa.array(np.insert(offset + pieces[:, 3], bounds[:-1], 0), pa.int64())
        return pa.RecordBatch.from_arrays(
            [pa.array(number + np.arange(n), pa.int64()), pa.array(np.diff(edges), pa.int32()), *(pa.array([x] * n, pa.int32()) for x in (capacity, np.dtype(self.kind).itemsize)), *(pa.array([x[i:j].tobytes() for i, j in parts], pa.binary()) for x in (out, positions)), lists(cumulative, bounds + np.arange(len(bounds))), lists(names, bounds), lists(pa.array(pieces[:, 1], pa.int32()), bounds), lists(pa.array(pieces[:, 2], pa.int64()), bounds)],
            names=["matrix_id", "n_sequences", "capacity", "id_bytes", "ids", "positions", "cumulative", "doc_ids", "pieces", "starts"],
        )


def token_matrices(docs: DataFrame, path: str, *, end_id: int = 2, pad_id: int = 0, capacity: int = 1024, rows: int = ROWS, block_tokens: int = BLOCK_TOKENS, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """One row a matrix of at most ``rows`` sequences: ``matrix_id, n_sequences, capacity, id_bytes, ids, positions, cumulative, doc_ids, pieces, starts``.

    ``ids`` and ``positions`` are n_sequences x capacity little-endian numbers, row by row: ids of ``id_bytes`` bytes with ``pad_id``
    after a sequence's last segment, positions (2 bytes up to a capacity of 65,536) that restart at each segment. ``cumulative``
    has 0 and the end of each segment for each sequence; the others name each segment's document, piece and first id in it.
    A document is its ids and the end id; longer ones than the capacity are cut without loss, others never. Null and empty
    texts are the end id alone; repeated rows are documents of their own; other columns are not read; an empty table gives
    no rows. Sequences have pieces of at most ``block_tokens`` tokens of one task's rows, and a document more. Matrices are
    numbered by task and order in it, so a task that runs again gives the same ones.
    """
    kind = id_type(path, end_id, pad_id)
    body = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("body"))
    own = body.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, block, number = encoder(path), Block(capacity, kind, end_id), TaskContext.get().partitionId() * PER_TASK
        for batch in batches:
            _, offsets = text_bytes(batch.column("body"))
            for i, j in steps(offsets):
                block.add(batch.column("doc_id").slice(i, j - i), *coder.encode([x or "" for x in batch.column("body").slice(i, j - i).to_pylist()]))
                if block.tokens >= block_tokens:
                    yield (done := block.packed(rows, pad_id, number))
                    number += len(done)
                    block.clear()
        if block.tokens:
            yield block.packed(rows, pad_id, number)

    return body.mapInArrow(run, f"matrix_id long, n_sequences int, capacity int, id_bytes int, ids binary, positions binary, cumulative array<array<long>>, doc_ids array<array<{own}>>, pieces array<array<int>>, starts array<array<long>>")


def write_matrices(docs: DataFrame, path: str, folder: str, **options) -> None:
    """Writes ``token_matrices`` as Parquet files to a folder that all executors share; ids and positions stay raw bytes."""
    token_matrices(docs, path, **options).write.parquet(folder)


def read_documents(spark: SparkSession, folder: str) -> DataFrame:
    """The ids of every document from written matrices: ``doc_id, n_tokens, ids`` (bytes, its pieces one after another), for ids that name one row each."""
    table = spark.read.parquet(folder)
    segment = "named_struct('doc_id', doc_ids[r][k], 'start', starts[r][k], 'n', cumulative[r][k + 1] - cumulative[r][k], 'ids', substring(ids, cast((r * capacity + cumulative[r][k]) * id_bytes + 1 as int), cast((cumulative[r][k + 1] - cumulative[r][k]) * id_bytes as int)))"
    every = f"flatten(transform(sequence(0, n_sequences - 1), r -> transform(sequence(0, size(doc_ids[r]) - 1), k -> {segment})))"
    parts = table.select(F.explode(F.expr(every)).alias("s")).select("s.*")
    whole = parts.groupBy("doc_id").agg(F.sum("n").alias("n_tokens"), F.array_sort(F.collect_list(F.struct("start", "ids"))).alias("parts"))
    return whole.select("doc_id", "n_tokens", F.expr("aggregate(parts, cast('' as binary), (a, p) -> concat(a, p.ids))").alias("ids"))
