"""What the operators share: tables, stored results and Arrow text as numpy bytes."""

from __future__ import annotations

import contextlib
import ctypes
import re
import uuid
from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostgraph.sources.tables import shared_folder, spread

#: Bytes of text that one vectorised step works on; a longer text is a step of its own.
STEP_BYTES = 1 << 20
#: Rows of ids that may be broadcast.
BROADCAST_ROWS = 2_000_000
#: By name, what drops a cache that a Python worker keeps from task to task.
CACHES: dict[str, Callable[[], None]] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spread(table(spark, sf_dir, "documents"))


def stored(df: DataFrame) -> DataFrame:
    """The same rows, written as Parquet to the shared folder and read again: columns stay prunable and compressed."""
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/hostgraph-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded(ids: DataFrame) -> DataFrame:
    """A stored table of a few ids a row, marked for a broadcast if its counted rows are at most ``BROADCAST_ROWS``; a larger one is joined by a shuffle, with the same rows as result."""
    return F.broadcast(ids) if ids.count() <= BROADCAST_ROWS else ids


def free(*tables: DataFrame) -> None:
    """Deletes tables that ``stored`` has written and whose every reader has been stored since."""
    for df in tables:
        for path in {re.sub(r"(/hostgraph-[0-9a-f]{32})/.*", r"\1", x) for x in df.inputFiles()}:
            if re.search(r"/hostgraph-[0-9a-f]{32}$", path):
                jvm, context = df.sparkSession.sparkContext._jvm, df.sparkSession.sparkContext
                folder = jvm.org.apache.hadoop.fs.Path(path)
                folder.getFileSystem(context._jsc.hadoopConfiguration()).delete(folder, True)


def crc_bucket(doc_id: str, modulus: int):
    """crc32 of the id as text, modulo: what splits held-out rows from training rows. A null id counts as the text ''."""
    return F.pmod(F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of an Arrow string column and the rows' offsets in them; null is empty. What earlier batches have left unused goes back to the system."""
    pa.default_memory_pool().release_unused()
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n, (_, offsets, data) = len(column), column.buffers()
    at = np.frombuffer(offsets, np.int64 if wide else np.int32, n + 1, column.offset * (8 if wide else 4)).astype(np.int64) if n else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[at[0] : at[-1]], at - at[0]


def give_back(keep: str = "") -> None:
    """Memory that this process holds and does not use goes back to the system: caches but the one to keep, tables of powers, Arrow's pool and, where the C library can, its heap."""
    for name, drop in CACHES.items():
        if name != keep:
            drop()
    for kind in (Rolling, *Rolling.__subclasses__()):
        kind._up = kind._down = np.ones(1, np.uint64)
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], keep: str = "") -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same function of batches for a task; a Python worker outlives its task, so what another's has left is given back before it and what its own has used at its end, but for one cache."""

    @wraps(run)
    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back(keep)
        try:
            yield from run(batches)
        finally:
            give_back(keep)

    return whole


def steps(offsets: np.ndarray, budget: int = STEP_BYTES) -> Iterator[tuple[int, int]]:
    """Runs of rows [i, j) with at most ``budget`` bytes each, at least one row."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + budget, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def split_mix(n: int, seed: int) -> np.ndarray:
    """n well-mixed 64-bit words drawn from a counter."""
    with np.errstate(over="ignore"):
        z = np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)
        return mix(z)


def mix(z: np.ndarray) -> np.ndarray:
    """A bijective finaliser over 64-bit words."""
    with np.errstate(over="ignore"):
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


class Rolling:
    """Polynomial fingerprints modulo 2^64 of any substring of one array of symbols, from prefix sums.

    fingerprint([s, e)) = (prefix[e] - prefix[s]) * base^-s, so equal strings have equal values wherever they stand.
    """

    BASE = 0x5851F42D4C957F2D | 1
    _up = np.ones(1, np.uint64)
    _down = np.ones(1, np.uint64)

    def __init__(self, values: np.ndarray):
        n = len(values)
        up, self.down = Rolling.powers(n + 1)
        self.prefix = np.zeros(n + 1, np.uint64)
        np.cumsum(values * up[:n], out=self.prefix[1:])

    @classmethod
    def powers(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls._up) < n:
            size = 1 << (n - 1).bit_length()
            base, back = np.uint64(cls.BASE), np.uint64(pow(cls.BASE, -1, 1 << 64))
            up, down = np.full(size, base), np.full(size, back)
            up[0] = down[0] = 1
            cls._up, cls._down = np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64)
        return cls._up, cls._down

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.prefix[end] - self.prefix[start]) * self.down[start]

    def windows(self, width: int) -> np.ndarray:
        """The fingerprint of every window of ``width`` symbols, by start."""
        n = len(self.prefix) - width
        if n <= 0:
            return np.zeros(0, np.uint64)
        return (self.prefix[width:] - self.prefix[:n]) * self.down[:n]


#: One 64-bit value a byte, and the lower-casing of A-Z alone.
BYTE_VALUE = split_mix(256, 17)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def byte_class(*ranges: tuple[int, int]) -> np.ndarray:
    """A table of 256 booleans: true in the given inclusive ranges."""
    out = np.zeros(256, bool)
    for low, high in ranges:
        out[low : high + 1] = True
    return out


#: White space of the contracts: 0x20 and 0x09-0x0D.
IS_SPACE = byte_class((0x20, 0x20), (0x09, 0x0D))
#: Letters and digits of ASCII, once lower-cased, and every byte of a longer code point.
IS_ALNUM = byte_class((0x30, 0x39), (0x61, 0x7A), (0x80, 0xFF))


def word_spans(is_word: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of true bytes that lie within one row, and the first word of each row (n + 1 values)."""
    n = len(is_word)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    first = np.zeros(n + 1, bool)
    first[offsets] = True
    start = is_word.copy()
    start[1:] &= ~is_word[:-1] | first[1:n]
    end = is_word.copy()
    end[:-1] &= ~is_word[1:] | first[1:n]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def per_row(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sums of ``values`` over the runs [bounds[i], bounds[i + 1]); empty runs give 0."""
    total = np.zeros(len(values) + 1, np.result_type(values.dtype, np.int64) if values.dtype != np.float64 else np.float64)
    np.cumsum(values, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]
