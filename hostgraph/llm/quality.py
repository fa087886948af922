"""Quality classifier: gradient-boosted trees on histograms of document statistics, flattened into arrays.

Trees are fitted on the driver from a bounded sample of labelled rows (``fit_rows``, chosen by a hash of the id, so at
random and alike at every size); every document is scored by numpy, all rows of a batch stepping down one tree together.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.llm.common import crc_bucket, steps, text_bytes
from hostgraph.llm.textstats import FEATURES, Words

BINS = 64


@dataclass
class Forest:
    """Complete trees of one depth as arrays: node k has children 2k + 1 and 2k + 2, the last level holds the values."""

    base: float
    feature: np.ndarray  # trees x inner nodes
    threshold: np.ndarray
    value: np.ndarray  # trees x leaves
    depth: int

    def margin(self, x: np.ndarray) -> np.ndarray:
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for feature, threshold, value in zip(self.feature, self.threshold, self.value, strict=True):
            node = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                node = 2 * node + 1 + (x[rows, feature[node]] > threshold[node])
            out += value[node - (len(threshold))]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.margin(x)))


def fit_forest(x: np.ndarray, y: np.ndarray, *, trees: int = 80, depth: int = 4, rate: float = 0.15, least: float = 4.0, penalty: float = 1.0) -> Forest:
    """Second-order boosting of the logistic loss, splits chosen on histograms of quantile bins. Without both classes: a constant."""
    n, width = x.shape if len(x) else (0, len(FEATURES))
    mean = (y.sum() + 0.5) / (n + 1.0)
    base = float(np.log(mean / (1 - mean)))
    inner = (1 << depth) - 1
    if n < 2 or y.min() == y.max():
        return Forest(base, np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, inner + 1)), depth)
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, BINS + 1)[1:-1])) for f in range(width)]
    binned = np.column_stack([np.searchsorted(c, x[:, f], "left") for f, c in enumerate(cuts)])
    margin, forest = np.full(n, base), []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        gradient, hessian = y - p, p * (1 - p)
        feature, threshold = np.zeros(inner, np.int64), np.full(inner, np.inf)
        node = np.zeros(n, np.int64)
        for level in range(depth):
            first, count = (1 << level) - 1, 1 << level
            slot = ((node - first)[:, None] * width + np.arange(width)) * BINS + binned
            g = np.bincount(slot.ravel(), np.repeat(gradient, width), count * width * BINS).reshape(count, width, BINS)
            h = np.bincount(slot.ravel(), np.repeat(hessian, width), count * width * BINS).reshape(count, width, BINS)
            gl, hl = g.cumsum(2), h.cumsum(2)
            gt, ht = gl[:, :, -1:], hl[:, :, -1:]
            gain = gl**2 / (hl + penalty) + (gt - gl) ** 2 / (ht - hl + penalty) - gt**2 / (ht + penalty)
            gain[(hl < least) | (ht - hl < least)] = 0
            best = gain.reshape(count, -1).argmax(1)
            for k in range(count):
                f, b = divmod(int(best[k]), BINS)
                if gain[k, f, b] > 1e-9 and b < len(cuts[f]):
                    feature[first + k], threshold[first + k] = f, cuts[f][b]
            node = 2 * node + 1 + (x[np.arange(n), feature[node]] > threshold[node])
        leaf = node - inner
        value = rate * np.bincount(leaf, gradient, inner + 1) / (np.bincount(leaf, hessian, inner + 1) + penalty)
        margin += value[leaf]
        forest.append((feature, threshold, value))
    return Forest(base, *(np.array(v) for v in zip(*forest, strict=True)), depth)


def statistics(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray]]:
    """Features of the rows [i, j) of a batch, step by step."""
    data, offsets = text_bytes(column)
    for i, j in steps(offsets):
        yield i, j, Words(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]).features()


def features(docs: DataFrame, columns: list[str]) -> DataFrame:
    """Document statistics of the column ``body`` as an array column ``x`` beside the given columns."""
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, x in statistics(batch.column("body")):
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(i, j - i) for c in columns), pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), x.shape[1]).cast(pa.list_(pa.float64()))], names=[*columns, "x"])

    return docs.select(*columns, "body").mapInArrow(run, ", ".join(f"{c} {kinds[c]}" for c in columns) + ", x array<double>")


def fit_classifier(docs: DataFrame, labels: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", label_column: str = "quality", fit_rows: int = 40_000, folds: int = 5, **options) -> Forest:
    """Trees from labelled rows whose id is not held out (crc32 of the id modulo ``folds`` is 0). At most about ``fit_rows`` rows reach the driver."""
    own = labels.where(F.col(label_column).isNotNull() & (crc_bucket(id_column, folds) != 0)).select(F.col(id_column).alias("key"), F.col(label_column).cast("int").alias("y"))
    size = own.count()
    keep = F.pmod(F.xxhash64("key"), F.lit(1 << 20)) < F.lit(min(1 << 20, int((1 << 20) * fit_rows / max(1, size))))
    body = docs.select(F.col(id_column).alias("key"), F.col(text_column).alias("body")).where(keep)
    rows = features(body.join(own.where(keep).dropDuplicates(["key", "y"]), "key"), ["key", "y"]).select("key", "y", "x").toArrow()
    order = np.argsort(rows.column("key").to_numpy(), kind="stable")  # float sums then don't depend on how rows arrive
    x = np.array(rows.column("x").combine_chunks().flatten()).reshape(-1, len(FEATURES))[order]
    return fit_forest(x, rows.column("y").to_numpy()[order].astype(float), **options)


def score_quality(docs: DataFrame, forest: Forest, *, id_column: str = "doc_id", text_column: str = "text", cut: float = 0.3, folds: int = 5) -> DataFrame:
    """``doc_id, held_out, score, predicted`` for every row. Null and empty texts have all statistics 0 and are scored as such; repeated rows each keep a row; other columns are not read; an empty table has no rows."""
    spec = docs.sparkSession.sparkContext.broadcast(forest)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j, x in statistics(batch.column("body")):
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(i, j - i), pa.array(spec.value.score(x))], names=["doc_id", "score"])

    body = docs.select(F.col(id_column).alias("doc_id"), F.col(text_column).alias("body"))
    scored = body.mapInArrow(run, f"doc_id {body.schema['doc_id'].dataType.simpleString()}, score double")
    return scored.select("doc_id", (crc_bucket("doc_id", folds) == 0).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))
