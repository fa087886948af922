"""Token counts of whole texts; a huge text is encoded in overlapping chunks that are spliced where both agree.

Two chunks share an overlap. Past a place where a single blank stands between two characters that are not white
space, the vocabulary's pattern starts a pre-token whatever stands before, so ids from there on do not depend on
the text to the left. Such a place where both encodings start a pre-token is a proven common boundary. An overlap
without one is doubled and encoded again.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.llm.bpe import BLANK, SPACE, classes, code_points, encoder
from hostgraph.llm.common import steps, text_bytes

#: Texts of more UTF-8 bytes than this are cut into chunks, of so many characters and with so much overlap at first.
HUGE_BYTES, CHUNK, OVERLAP = 1 << 16, 1 << 14, 256


def stable(points: np.ndarray) -> np.ndarray:
    """Where a lone blank stands between characters that are not white space: a pre-token starts there in any context."""
    kind = classes()[points]
    inner = (points[1:-1] == BLANK) & (kind[:-2] != SPACE) & (kind[2:] != SPACE)
    return np.flatnonzero(inner) + 1


def chunks_of(text: str, special: list[str], chunk: int = CHUNK, overlap: int = OVERLAP) -> list[tuple[int, int, int]]:
    """Chunks (start, end, overlap with the next) that cover a text. An overlap without a stable place, or one that cuts
    a special string, is widened until it has one or the text ends."""
    out, start, n = [], 0, len(text)
    longest = max(map(len, special), default=0)
    while start + chunk + overlap < n:
        end, wide = start + chunk + overlap, overlap
        while end < n:
            around = text[max(0, end - wide - longest) : end + longest]
            points = code_points([text[end - wide : end]])[0]
            if len(points) > 2 and len(stable(points)) and not any(s in around for s in special):
                break
            wide *= 2
            end = start + chunk + wide
        if end >= n:
            break
        out.append((start, end, wide))
        start = end - wide
    return [*out, (start, n, 0)]


class Splice:
    """Encodings of neighbouring chunks, joined at common stable boundaries."""

    def __init__(self, path: str):
        self.encoder = encoder(path)

    def ends(self, part: str, left: int, right: int) -> tuple[int, list[int], list[int], list[int], list[int]]:
        """Tokens of a chunk, and for its two overlaps the stable boundaries (from the overlap's start) with the tokens before each."""
        if any(s in part for s in self.encoder.special):
            return self.special_ends(part, left, right)
        starts, before = self.encoder.offsets(part)
        places = stable(code_points([part])[0]) if len(part) > 2 else np.zeros(0, np.int64)
        places = np.intersect1d(places, starts)
        count = before[np.searchsorted(starts, places)] if len(places) else places
        head, tail = places < left, places >= len(part) - right
        return int(before[-1]), places[head].tolist(), count[head].tolist(), (places[tail] - (len(part) - right)).tolist(), count[tail].tolist()

    def special_ends(self, part: str, left: int, right: int):
        coded = self.encoder.library.encode(part, add_special_tokens=False)
        starts = np.array([a for a, _ in coded.offsets])
        places = np.intersect1d(stable(code_points([part])[0]), starts)
        count = np.searchsorted(starts, places)
        head, tail = places < left, places >= len(part) - right
        return len(coded.ids), places[head].tolist(), count[head].tolist(), (places[tail] - (len(part) - right)).tolist(), count[tail].tolist()


def join_counts(rows: list[tuple[int, list[int], list[int], list[int], list[int]]]) -> int | None:
    """Tokens of a whole text from its chunks in order, or None where two neighbours share no boundary."""
    total, skipped = 0, 0
    for k, (tokens, _, _, tail, tail_count) in enumerate(rows):
        if k + 1 == len(rows):
            return total + tokens - skipped
        own = dict(zip(tail, tail_count, strict=True))
        common = [(place, own[place], after) for place, after in zip(rows[k + 1][1], rows[k + 1][2], strict=True) if place in own]
        if not common:
            return None
        _, before, after = common[len(common) // 2]
        total, skipped = total + before - skipped, after
    return total


def spliced_count(text: str, path: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> int:
    """Tokens of one text by overlapping chunks; overlaps double until every two neighbours align, in the end to the whole text."""
    splice = Splice(path)
    while True:
        spans = chunks_of(text, splice.encoder.special, chunk, overlap)
        rows = [splice.ends(text[a:b], spans[k - 1][2] if k else 0, wide) for k, (a, b, wide) in enumerate(spans)]
        total = join_counts(rows)
        if total is not None:
            return total
        overlap *= 2


def count_tokens(docs: DataFrame, path: str, *, id_column: str = "doc_id", text_column: str = "text", limit: int = 1024, huge_bytes: int = HUGE_BYTES, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """``doc_id, n_bytes, n_tokens, over_limit`` for every row, as the tokenizer file's library counts whole texts.

    Null and empty texts have 0 bytes and 0 tokens; repeated rows keep a row each; other columns are not read. A text of
    more than ``huge_bytes`` is encoded in chunks of ``chunk`` characters, so the worker holds ids of one chunk at a time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(path)
        for batch in batches:
            _, offsets = text_bytes(batch.column("body"))
            size = np.diff(offsets)
            for i, j in steps(offsets):
                texts = batch.column("body").slice(i, j - i).to_pylist()
                huge = size[i:j] > huge_bytes
                count = own.counts(["" if text is None or over else text for text, over in zip(texts, huge, strict=True)])
                for k in np.flatnonzero(huge):
                    count[k] = spliced_count(texts[k], path, chunk, overlap)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(i, j - i), pa.array(size[i:j], pa.int64()), pa.array(count, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    body = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("body"))
    kind = body.schema["doc_id"].dataType.simpleString()
    return body.mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)


def count_frame(texts: list[str | None], path: str) -> pd.DataFrame:
    """Counts by the library itself, for tests."""
    library = encoder(path).library
    return pd.DataFrame({"n_tokens": [len(library.encode(t or "", add_special_tokens=False).ids) for t in texts]})
