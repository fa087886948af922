"""Quality rules: counts of words, symbols and repeats, then bands of n-gram perplexity for each language.

The model is modified Kneser-Ney over runs of four UTF-8 bytes (a run of white space is one blank, a text starts and ends
with a line end). Spark counts over all documents how many have a run; one less is its count, so that a text is judged by
all others: what it alone has counts nothing. The continuation counts of the lower orders follow. Each order is kept in sorted arrays of keys, found by binary search; a key is its run's bytes, a hash without
collisions. A language has at most 2^24 keys of the lower orders however large the corpus is. Those of the highest order
are cut by ranges into shards of a stated size, and texts take one pass for each set of shards that a broadcast holds.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostgraph.llm.common import IS_SPACE, lean, per_row, steps, stored, text_bytes
from hostgraph.llm.textstats import IS_POINT, IS_SYMBOL, Words

ORDER, END, BLANK = 4, 0x0A, 0x20
#: Keys of the highest order that one broadcast may hold; further ones take further passes.
ENTRIES = 1 << 22
#: Bytes of text of one step, which holds arrays of many times that size.
STEP_BYTES = 1 << 18
#: Keys that a task gathers before it sums them up.
GATHERED = 1 << 20
#: Width of a band, in robust standard deviations of the log-perplexity around its median, by language and length class.
BELOW, ABOVE = 4.0, 6.0
#: Groups with fewer documents than this use the band of the nearest wider group.
LEAST_DOCUMENTS = 30


def stream(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Symbols of several texts with three line ends before each and after the last, and where each text's end symbol stands."""
    space = IS_SPACE[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    keep = ~space
    keep[1:] |= ~space[:-1]
    keep |= edge[:-1]
    size = per_row(keep.astype(np.int64), offsets)
    row, pad = np.repeat(np.arange(len(size)), size), ORDER - 1
    out = np.full(int(size.sum()) + pad * (len(size) + 1), END, np.uint8)
    out[np.arange(len(row)) + pad * (row + 1)] = np.where(space[keep], BLANK, data[keep])
    return out, pad * np.arange(1, len(size) + 1) + np.cumsum(size)


def grams(symbols: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the runs that predict a symbol of a text (all but those that end on a line end that only opens the next), by their place, and which those are."""
    pad = ORDER - 1
    inside = np.ones(len(symbols) - pad, bool)
    for k in range(1, pad):
        inside[ends + k - pad] = False
    wide = symbols.astype(np.uint32)
    key = np.zeros(len(inside), np.uint32)
    for k in range(ORDER):
        key = (key << np.uint32(8)) | wide[k : k + len(inside)]
    return key, inside


def by_language(batch: pa.RecordBatch) -> Iterator[tuple[str, np.ndarray, np.ndarray, np.ndarray]]:
    """Rows of each language of a batch, in steps: language, row numbers, bytes and offsets."""
    lang = batch.column("lang")
    for name in pc.unique(lang).to_pylist():
        rows = np.flatnonzero(pc.equal(lang, name).to_numpy(zero_copy_only=False))
        data, offsets = text_bytes(batch.column("body").take(pa.array(rows)))
        for i, j in steps(offsets, STEP_BYTES):
            yield name, rows[i:j], data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]


def summed(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, and the sums of their counts."""
    key, n = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(key)
    key = key[order]
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
    return key[first], np.add.reduceat(n[order], first) if len(key) else n


def count_grams(body: DataFrame) -> DataFrame:
    """``lang, key, n`` over rows (lang, body): the rows that have a run, less one, where that is not 0. Each task sums what it has read before anything is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}
        for batch in batches:
            for name, _, data, offsets in by_language(batch):
                symbols, ends = stream(data, offsets)
                key, inside = grams(symbols, ends)
                row = np.repeat(np.arange(len(ends), dtype=np.uint64), np.diff(np.concatenate([[0], ends[:-1], [len(key)]])))
                own = np.unique((row[inside] << np.uint64(32)) | key[inside])
                parts = held.setdefault(name, [])
                parts.append(np.unique(own.astype(np.uint32), return_counts=True))
                if len(parts) > 1 and sum(len(k) for k, _ in parts[1:]) > max(GATHERED, len(parts[0][0])):
                    held[name] = [summed(parts)]
        for name, parts in held.items():
            key, n = summed(parts)
            yield pa.RecordBatch.from_arrays([pa.array([name], pa.string()).take(pa.array(np.zeros(len(key), np.int64))), pa.array(key, pa.int64()), pa.array(n, pa.int64())], names=["lang", "key", "n"])

    return body.select("lang", "body").mapInArrow(lean(run), "lang string, key long, n long").groupBy("lang", "key").agg((F.sum("n") - 1).alias("n")).where("n > 0")


def discounts(counts: np.ndarray) -> np.ndarray:
    """The three modified Kneser-Ney discounts, for counts 1, 2 and more, from how many keys have the counts 1, 2, 3 and 4."""
    n = counts.astype(float)
    if min(n[:3]) == 0:
        return np.array([0.0, 0.5, 0.5, 0.5])
    y = n[0] / (n[0] + 2 * n[1])
    return np.clip([0.0, 1 - 2 * y * n[1] / n[0], 2 - 3 * y * n[2] / n[1], 3 - 4 * y * n[3] / n[2]], [0.0, 0.05, 0.05, 0.05], [0, 1, 2, 3])


def times(count: np.ndarray) -> np.ndarray:
    return np.array([np.sum(count == k) for k in (1, 2, 3, 4)])


def level(key: np.ndarray, count: np.ndarray, discount: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of one order: each key's discounted share of its context, the contexts in order, and the weight that each leaves to the lower order."""
    context = key >> key.dtype.type(8)
    distinct, first, owner = np.unique(context, return_index=True, return_inverse=True)
    total = np.add.reduceat(count, first) if len(key) else count
    taken = discount[np.minimum(count, 3)]
    left = np.add.reduceat(taken, first) if len(key) else taken
    return (count - taken) / total[owner], distinct, left / np.maximum(total, 1)


def found(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where wanted keys stand among sorted ones, and which do."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


@dataclass
class Lower:
    """The orders below the highest, from the distinct symbols before each run of three: probabilities by key, and weights by context."""

    keys: np.ndarray
    p: np.ndarray
    left: np.ndarray  # by the two bytes of a context; 1 where it has never been seen
    pairs: np.ndarray  # probabilities by two bytes

    @classmethod
    def of(cls, keys: np.ndarray, before: np.ndarray) -> Lower:
        pair, pair_n = np.unique(keys & np.uint32(0xFFFF), return_counts=True)
        single, single_n = np.unique(pair & np.uint32(0xFF), return_counts=True)
        p = np.full(256, 1 / 256)
        share, _, left = level(single, single_n, discounts(times(single_n)))
        p = p * (left[0] if len(left) else 1.0)
        p[single] += share
        share, context, left = level(pair, pair_n, discounts(times(pair_n)))
        weight = np.ones(256)
        weight[context] = left
        pairs = weight[:, None] * p[None, :]
        pairs.ravel()[pair] += share
        share, context, left = level(keys, before, discounts(times(before)))
        weight = np.ones(1 << 16)
        weight[context] = left
        return cls(keys, share + weight[keys >> np.uint32(8)] * pairs.ravel()[keys & np.uint32(0xFFFF)], weight, pairs.ravel())

    def probability(self, wanted: np.ndarray) -> np.ndarray:
        """Of the last of three bytes, given the other two."""
        out = self.left[wanted >> np.uint32(8)] * self.pairs[wanted & np.uint32(0xFFFF)]
        at, held = found(self.keys, wanted)
        out[held] = self.p[at[held]]
        return out


@dataclass
class KneserNey:
    """One language's model, or the shard of it whose keys lie in [low, high]: sorted keys, their probabilities, sorted contexts and their weights."""

    low: int
    high: int
    keys: np.ndarray
    p: np.ndarray
    contexts: np.ndarray
    left: np.ndarray
    lower: Lower

    @classmethod
    def of(cls, low: int, high: int, keys: np.ndarray, count: np.ndarray, discount: np.ndarray, lower: Lower) -> KneserNey:
        """From the counts of sorted keys; a shard has all keys of each context that it has."""
        share, contexts, left = level(keys, count, discount)
        at = np.searchsorted(contexts, keys >> np.uint32(8))
        return cls(low, high, keys, share + left[at] * lower.probability(keys & np.uint32(0xFFFFFF)) if len(keys) else share, contexts, left, lower)

    def probability(self, wanted: np.ndarray) -> np.ndarray:
        """Of the last of four bytes, given the other three."""
        out = np.empty(len(wanted))
        at, held = found(self.keys, wanted)
        out[held] = self.p[at[held]]
        rest = wanted[~held]
        at, known = found(self.contexts, rest >> np.uint32(8))
        weight = np.ones(len(rest))
        weight[known] = self.left[at[known]]
        out[~held] = weight * self.lower.probability(rest & np.uint32(0xFFFFFF))
        return out

    def surprise(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Sums of -log p over the symbols of each text, its end included, as far as this shard has them, and the number of all its symbols."""
        symbols, ends = stream(data, offsets)
        key, inside = grams(symbols, ends)
        inside &= (key >= self.low) & (key <= self.high)
        distinct, which = np.unique(key[inside], return_inverse=True)
        value = np.zeros(len(key))
        value[inside] = -np.log(self.probability(distinct))[which]
        pad = ORDER - 1
        first = np.concatenate([[0], ends[:-1]])  # by place of the run's first symbol
        return per_row(value, np.append(first, len(value))), ends - np.concatenate([[0], ends[:-1]]) - pad + 1


def base_counts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words of each text."""
    w = Words(data, offsets)
    return np.column_stack([w.count, w.sums(IS_POINT & ~IS_SPACE), w.sums(IS_SYMBOL), w.duplicate_lines(), w.repeated_windows(5)])


COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def failed(counts: np.ndarray, least_words: int, most_repeated: int) -> np.ndarray:
    return (counts[:, 0] < least_words) | (100 * counts[:, 4] > most_repeated * counts[:, 0])


def shards(sizes: list[tuple[str, int, int]], entries: int) -> list[list[tuple[str, int, int]]]:
    """Passes of (language, first prefix, last prefix): ranges of the first two bytes of keys, of at most ``entries`` keys a pass if a prefix has no more."""
    passes, room = [[]], entries
    for name, prefix, n in sorted(sizes):
        if n > room and room < entries:
            passes.append([])
            room = entries
        own = passes[-1]
        if own and own[-1][0] == name:
            own[-1] = (name, own[-1][1], prefix)
        else:
            own.append((name, prefix, prefix))
        room -= n
    # what lies between the prefixes that occur belongs to the shard before it
    flat = [(k, *x) for k, own in enumerate(passes) for x in own]
    out = [[] for _ in passes]
    for at, (k, name, first, _) in enumerate(flat):
        opens = at == 0 or flat[at - 1][1] != name
        closes = at + 1 == len(flat) or flat[at + 1][1] != name
        out[k].append((name, 0 if opens else first, 0xFFFF if closes else flat[at + 1][2] - 1))
    return out


def models_of(counts: DataFrame, entries: int) -> list[dict[str, KneserNey]]:
    """The languages' models in passes of at most ``entries`` keys of the highest order."""
    sizes = [tuple(r) for r in counts.groupBy("lang", F.shiftright("key", 16).cast("int").alias("prefix")).agg(F.count("*")).collect()]
    of_counts = {(r["lang"], r["n"]): r["keys"] for r in counts.where("n <= 4").groupBy("lang", "n").agg(F.count("*").alias("keys")).collect()}
    short = counts.groupBy("lang", F.col("key").bitwiseAND(0xFFFFFF).alias("key")).agg(F.count("*").alias("n"))

    def arrays(rows: DataFrame) -> dict[str, tuple[np.ndarray, np.ndarray]]:
        held, out = rows.toArrow(), {}
        for name in pc.unique(held.column("lang")).to_pylist():
            own = held.filter(pc.equal(held.column("lang"), name))
            key, n = own.column("key").to_numpy().astype(np.uint32), own.column("n").to_numpy()
            order = np.argsort(key)
            out[name] = key[order], n[order]
        return out

    passes = []
    for ranges in shards(sizes, entries) if sizes else []:
        names = [name for name, _, _ in ranges]
        lower = {name: Lower.of(*x) for name, x in arrays(short.where(F.col("lang").isin(names))).items()}
        within = F.lit(False)
        for name, first, last in ranges:
            within |= (F.col("lang") == name) & F.shiftright("key", 16).between(first, last)
        own = arrays(counts.where(within))
        none = np.zeros(0, np.uint32), np.zeros(0, np.int64)
        passes.append({name: KneserNey.of(first << 16, (last << 16) | 0xFFFF, *own.get(name, none), discounts(np.array([of_counts.get((name, k), 0) for k in (1, 2, 3, 4)])), lower[name]) for name, first, last in ranges})
    return passes


def length_class(size: np.ndarray) -> np.ndarray:
    """Powers of two of a text's bytes: short texts scatter more, so they have bands of their own."""
    return np.clip(np.floor(np.log2(size + 1.0)), 5, 24).astype(np.int32)


def scored(body: DataFrame, models: dict[str, KneserNey], carried: list[str], rules: tuple[int, int] | None, bands: Bands | None = None) -> DataFrame:
    """Surprise and symbols of rows (carried..., lang, body), null for a language without a model; with ``rules`` also counts, base_failed and length class; with ``bands`` only rows that pass, as they came."""
    spec = body.sparkSession.sparkContext.broadcast((models, bands))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, limits = spec.value
        for batch in batches:
            for name, rows, data, offsets in by_language(batch):
                own = batch.take(pa.array(rows))
                model = held.get(name)
                surprise, symbols = model.surprise(data, offsets) if model else (np.zeros(len(rows)), np.zeros(len(rows), np.int64))
                arrays = [*(own.column(x) for x in carried), pa.array(surprise, mask=symbols == 0), pa.array(symbols, pa.int64())]
                counts = base_counts(data, offsets) if rules else None
                if limits is not None:
                    edges = np.array([limits(name, int(c)) for c in length_class(np.diff(offsets))]).reshape(-1, 2)
                    value = surprise / np.maximum(symbols, 1)
                    within = (symbols == 0) | ((value >= edges[:, 0]) & (value <= edges[:, 1]))
                    yield own.filter(pa.array(~failed(counts, *rules) & within)).select(carried)
                    continue
                if rules:
                    arrays += [*(pa.array(counts[:, k], pa.int64()) for k in range(len(COUNTS))), pa.array(failed(counts, *rules)), own.column("lang"), pa.array(length_class(np.diff(offsets)))]
                yield pa.RecordBatch.from_arrays(arrays, names=[*carried, "surprise", "symbols", *([*COUNTS, "base_failed", "lang", "length_class"] if rules else [])])

    kinds = [f"`{x}` {body.schema[x].dataType.simpleString()}" for x in carried]
    more = [*(f"{c} long" for c in COUNTS), "base_failed boolean", "lang string", "length_class int"] if rules else []
    return body.mapInArrow(lean(run), ", ".join(kinds if bands is not None else [*kinds, "surprise double, symbols long", *more]))


class Bands:
    """Lower and upper log-perplexity by language and length class, from a histogram of all distinct texts that pass the base rules."""

    STEP = 1e-3

    def __init__(self, rows: list[tuple[str, int, int, int]], below: float, above: float, least: int):
        groups: dict[tuple[str | None, int | None], dict[int, int]] = {}
        for name, size, at, n in rows:
            for key in ((name, size), (name, None), (None, size), (None, None)):
                groups.setdefault(key, {})
                groups[key][at] = groups[key].get(at, 0) + n
        self.held = {}
        for key, bins in groups.items():
            value, n = np.array(sorted(bins)) * self.STEP, np.array([bins[b] for b in sorted(bins)])
            if n.sum() >= least:
                middle = weighted_median(value, n)
                spread = max(1.4826 * weighted_median(np.abs(value - middle), n), 5 * self.STEP)
                self.held[key] = middle - below * spread, middle + above * spread

    def __call__(self, name: str, size: int) -> tuple[float, float]:
        """The band of the language and length class, or the nearest wider group with documents enough; none is unbounded."""
        for key in ((name, size), (name, None), (None, size), (None, None)):
            if key in self.held:
                return self.held[key]
        return -np.inf, np.inf


def weighted_median(value: np.ndarray, n: np.ndarray) -> float:
    order = np.argsort(value, kind="stable")
    total = np.cumsum(n[order])
    return float(value[order][np.searchsorted(total, (total[-1] + 1) // 2)])


def bands_of(rows: DataFrame, below: float, above: float, least: int) -> Bands:
    """Bands of rows with ``text_hash``: copies of a text count once, else a text with many copies would be its class's whole spread."""
    at = F.round(F.col("log_perplexity") / Bands.STEP).cast("long").alias("at")
    texts = rows.where("not base_failed and log_perplexity is not null").groupBy("lang", "length_class", "text_hash").agg(F.min("log_perplexity").alias("log_perplexity"))
    held = texts.groupBy("lang", "length_class", at).agg(F.count("*").alias("n")).collect()
    return Bands([tuple(r) for r in held], below, above, least)


def prepared(docs: DataFrame, keep: list[str], text_column: str, language_column: str | None) -> DataFrame:
    lang = F.coalesce(F.col(language_column).cast("string"), F.lit("")) if language_column else F.lit("")
    body = F.coalesce(F.col(text_column), F.lit(""))
    return docs.select(*(F.col(x).alias(f"kept_{x}") for x in keep), lang.alias("lang"), F.xxhash64(body).alias("text_hash"), body.alias("body"))


class QualityRules:
    """Rules fitted to a corpus: models and bands. ``judge`` reports on every row, ``filter`` keeps the rows that pass.

    A document fails the base rules with fewer than ``least_words`` words or with over ``most_repeated`` percent of its words
    in repeated windows of five; else it is kept if its log-perplexity is within the band of its language and length.
    A null or empty text has no words and fails; a null language is a language of its own; one in which no
    two texts of the fitted corpus share a run has no perplexity, and the base rules alone decide; repeated rows keep a row each; an empty table gives no rows and no
    bands; only the named columns are read. A broadcast holds ``entries`` keys of the highest order; more of them take
    further passes over the texts, whose sums are added up.
    """

    def __init__(self, docs: DataFrame, *, text_column: str = "text", language_column: str | None = "lang", least_words: int = 10, most_repeated: int = 20, below: float = BELOW, above: float = ABOVE, least_documents: int = LEAST_DOCUMENTS, entries: int = ENTRIES):
        self.text_column, self.language_column = text_column, language_column
        self.rules, self.below, self.above, self.least_documents = (least_words, most_repeated), below, above, least_documents
        self.models = models_of(stored(count_grams(prepared(docs, [], text_column, language_column))), entries)

    def measured(self, docs: DataFrame, keep: list[str]) -> DataFrame:
        """Counts, base_failed, language, length class and log-perplexity of each row, beside its columns of ``keep``."""
        body, carried = prepared(docs, keep, self.text_column, self.language_column), [*(f"kept_{x}" for x in keep), "text_hash"]
        if len(self.models) < 2:
            rows = scored(body, self.models[0] if self.models else {}, carried, self.rules)
        else:
            body = stored(body.withColumn("row", F.monotonically_increasing_id()))
            rows = scored(body, self.models[0], [*carried, "row"], self.rules)
            parts = rows.select("row", "surprise", "symbols")
            for models in self.models[1:]:
                parts = parts.unionByName(scored(body.where(F.col("lang").isin(list(models))), models, ["row"], None))
            total = parts.groupBy("row").agg(F.sum("surprise").alias("surprise"), F.max("symbols").alias("symbols"))
            rows = rows.drop("surprise", "symbols").join(total, "row").drop("row")
        return stored(rows.withColumn("log_perplexity", F.try_divide("surprise", "symbols")).drop("surprise", "symbols"))

    def verdicts(self, rows: DataFrame) -> DataFrame:
        """Adds ``lower, upper`` and ``kept`` to measured rows."""
        bands = bands_of(rows, self.below, self.above, self.least_documents)
        groups = [(r["lang"], r["length_class"]) for r in rows.select("lang", "length_class").distinct().collect()]
        edges = rows.sparkSession.createDataFrame([(*g, *map(float, bands(*g))) for g in groups], "lang string, length_class int, lower double, upper double")
        within = F.col("log_perplexity").isNull() | F.col("log_perplexity").between(F.col("lower"), F.col("upper"))
        return rows.join(F.broadcast(edges), ["lang", "length_class"]).withColumn("kept", ~F.col("base_failed") & within)

    def judge(self, docs: DataFrame, id_column: str = "doc_id") -> DataFrame:
        """``doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, log_perplexity, lower, upper``."""
        return self.verdicts(self.measured(docs, [id_column])).select(F.col(f"kept_{id_column}").alias(id_column), *COUNTS, "base_failed", "kept", "log_perplexity", "lower", "upper")

    def filter(self, docs: DataFrame) -> DataFrame:
        """The documents that pass, with all their columns. With a model of one pass each text is scored twice, before and after the bands are known, and none is stored."""
        carried = [f"kept_{x}" for x in docs.columns]
        if len(self.models) > 1:
            kept = self.verdicts(self.measured(docs, docs.columns)).where("kept")
        else:
            bands = bands_of(self.measured(docs, []), self.below, self.above, self.least_documents)
            kept = scored(prepared(docs, docs.columns, self.text_column, self.language_column), self.models[0] if self.models else {}, carried, self.rules, bands)
        return kept.select(*(F.col(x).alias(name) for x, name in zip(carried, docs.columns, strict=True)))
