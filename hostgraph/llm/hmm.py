"""Hidden Markov language model: Baum-Welch over all training texts, exact sequence likelihood by the scaled forward recursion.

Frequent words have a code and emission probabilities of their own in every state. All others have the code of their
ending, a class whose emissions by state the model learns as well; a word's share of its class refines them. So every word
has emissions by state, they sum to 1, and vocabularies may grow without bound: the words of classes are joined to their
counts in Spark, never held by one worker. Expected counts of an iteration
are summed by each task and then across partitions by blocks; the driver holds states x codes numbers.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostgraph.llm.common import crc_bucket, per_row, split_mix, steps, stored, text_bytes

END, FIRST = 0, 1
#: Codes are unsigned 16-bit numbers: that many words at most have one of their own, each seen LEAST times or more, and
#: that many classes the others, by their last bytes.
CODED, LEAST, CLASSES, ENDING = 60_000, 3, 4096, 2
#: Distinct words that a task counts before it passes them on, tokens that one vectorised step holds, values a block has.
COUNTED, STEP_TOKENS, BLOCK = 400_000, 1 << 20, 1 << 13
#: The base score's addend, and the weight in tokens of the corpus shares that smooth a state's emissions.
BASE_ADD, SMOOTH = 0.1, 20.0


def words_of(text: bytes) -> list[bytes]:
    """Words of a text's bytes, A-Z lower-cased; splitting bytes splits at 0x20 and 0x09-0x0D alone."""
    return text.lower().split()


def count_words(body: DataFrame) -> DataFrame:
    """``word, n`` over all rows; each task sums what it has read before anything is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def out(held: Counter) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(held.keys()), pa.binary()), pa.array(list(held.values()), pa.int64())], names=["word", "n"])

        held: Counter = Counter()
        for batch in batches:
            data, offsets = text_bytes(batch.column("body"))
            for i, j in steps(offsets):
                held.update(words_of(join_rows(data, offsets, i, j)))
                if len(held) > COUNTED:
                    yield out(held)
                    held = Counter()
        yield out(held)

    return body.select("body").mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def join_rows(data: np.ndarray, offsets: np.ndarray, i: int, j: int) -> bytes:
    """The bytes of rows [i, j) with a blank after each."""
    return np.insert(data[offsets[i] : offsets[j]], offsets[i + 1 : j + 1] - offsets[i], 0x20).tobytes()


@dataclass
class Lexicon:
    """Coded words with their training counts, and the classes of the rest."""

    codes: dict[bytes, int]
    count: np.ndarray  # by code; END: training texts, then coded words, then the tokens of each class
    words: int  # distinct training tokens, the end included if there is a training text
    tokens: int
    class_words: np.ndarray  # distinct words of each class
    rare_once: int

    @property
    def first_class(self) -> int:
        return FIRST + len(self.codes)

    def base(self, c):
        return np.log10((c + BASE_ADD) / (self.tokens + BASE_ADD * (self.words + 1)))

    @property
    def discount(self) -> float:
        """What is taken from the count of each word in a class for words never seen: their share is that of such words seen once."""
        return min(0.9, max(0.1, self.rare_once / n)) if (n := int(self.class_words.sum())) else 0.0

    def rare_share(self, c, held, kinds):
        """A word's probability in its class, as a column of counts; 0 stands for all words never seen. ``held, kinds``: the class's tokens and words."""
        return F.when(c > 0, (c - self.discount) / held).when(held > 0, self.discount * kinds / held).otherwise(1.0)

    def classes(self, spark: SparkSession) -> DataFrame:
        rows = zip(range(CLASSES), self.count[self.first_class :].tolist(), self.class_words.tolist(), strict=True)
        return spark.createDataFrame(list(rows), "class long, held long, kinds long")


def class_of(word: bytes) -> int:
    return crc32(word[-ENDING:]) % CLASSES


def class_column(word: str):
    return F.crc32(F.substring(word, -ENDING, ENDING)) % CLASSES


def lexicon_of(counts: DataFrame, texts: int, coded: int) -> Lexicon:
    top = counts.where(F.col("n") >= LEAST).orderBy(F.desc("n"), "word").limit(coded).toArrow()
    words, n = top.column("word").to_pylist(), top.column("n").to_numpy()
    last = (int(n[-1]), words[-1]) if len(words) == coded else None
    rare = F.col("n") < LEAST if last is None else (F.col("n") < LEAST) | (F.col("n") < last[0]) | ((F.col("n") == last[0]) & (F.col("word") > F.lit(bytearray(last[1]))))
    held = np.zeros((CLASSES, 3), np.int64)
    for r in counts.where(rare).groupBy(class_column("word").alias("class")).agg(F.sum("n").alias("n"), F.count("*").alias("words"), F.count_if(F.col("n") == 1).alias("once")).collect():
        held[r["class"]] = r["n"], r["words"], r["once"]
    total, size = int(n.sum() + held[:, 0].sum()), len(words) + int(held[:, 1].sum())
    return Lexicon({w: FIRST + k for k, w in enumerate(words)}, np.concatenate([[texts], n, held[:, 0]]), size + (texts > 0), total + texts, held[:, 1], int(held[:, 2].sum()))


def encode(body: DataFrame, lexicon: Lexicon) -> DataFrame:
    """Rows (doc_id, train, body) as codes: ``doc_id, train, n, codes, rare`` (rare: words without a code of their own and how often)."""
    spec, first_class = body.sparkSession.sparkContext.broadcast(lexicon.codes), lexicon.first_class
    kind = body.schema["doc_id"].dataType.simpleString()
    entry = pa.list_(pa.struct([("word", pa.binary()), ("times", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = spec.value.get
        for batch in batches:
            data, offsets = text_bytes(batch.column("body"))
            raw = data.tobytes()
            for i, j in steps(offsets):
                codes, rare = [], []
                for k in range(i, j):
                    words = words_of(raw[offsets[k] : offsets[k + 1]])
                    own = [code(w) or first_class + class_of(w) for w in words]
                    odd = Counter(w for w, c in zip(words, own, strict=True) if c >= first_class)
                    rare.append([{"word": w, "times": n} for w, n in odd.items()])
                    own.append(END)
                    codes.append(np.array(own, "<u2").tobytes())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(i, j - i), batch.column("train").slice(i, j - i), pa.array([len(c) // 2 for c in codes], pa.int64()), pa.array(codes, pa.binary()), pa.array(rare, entry)], names=["doc_id", "train", "n", "codes", "rare"])

    return body.select("doc_id", "train", "body").mapInArrow(run, f"doc_id {kind}, train boolean, n long, codes binary, rare array<struct<word: binary, times: bigint>>")


@dataclass
class Model:
    start: np.ndarray
    move: np.ndarray
    emit: np.ndarray  # codes x states

    @classmethod
    def first(cls, lexicon: Lexicon, states: int, stay: float) -> Model:
        """Corpus shares, told apart by fixed noise, and states that tend to last."""
        share = shares(lexicon)
        noise = split_mix(len(share) * states, 41).astype(np.float64).reshape(-1, states) / 2.0**64
        emit = share[:, None] * np.exp(1.5 * (noise - 0.5))
        move = np.full((states, states), (1 - stay) / max(1, states - 1))
        np.fill_diagonal(move, stay if states > 1 else 1.0)
        return cls(np.full(states, 1 / states), move, emit / emit.sum(0))

    def improved(self, total: np.ndarray, lexicon: Lexicon) -> Model:
        """The parameters from summed expected counts."""
        states = len(self.start)
        start, move, emit = np.split(total[1:], [states, states + states * states])
        move, emit = move.reshape(states, states) + 0.1, emit.reshape(-1, states)
        emit = emit + SMOOTH * shares(lexicon)[:, None]
        return Model((start + 0.1) / (start + 0.1).sum(), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def shares(lexicon: Lexicon) -> np.ndarray:
    out = lexicon.count + 0.5
    return out / out.sum()


class Batch:
    """Sequences laid out by time, longest first: at each time the sequences that still run are the first ones."""

    def __init__(self, codes: np.ndarray, length: np.ndarray):
        self.order = np.argsort(-length, kind="stable")
        size = length[self.order]
        self.active = len(size) - np.searchsorted(size[::-1], np.arange(size[0]), "right")
        self.at = np.concatenate([[0], np.cumsum(self.active)])
        begin = (np.cumsum(length) - length)[self.order]
        time = np.arange(len(codes)) - np.repeat(np.cumsum(length) - length, length)
        rank = np.empty(len(size), np.int64)
        rank[self.order] = np.arange(len(size))
        where = self.at[time] + np.repeat(rank, length)
        self.codes = np.empty(len(codes), np.int64)
        self.codes[where] = codes
        self.size, self.begin = size, begin

    def forward(self, model: Model, kind: type = np.float64) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Scaled forward values, scales and emissions of every token."""
        emission = model.emit.astype(kind)[self.codes]
        alpha = emission.copy()
        scale = np.empty(len(alpha), kind)
        move = model.move.astype(kind)
        before = None
        for a, b in zip(self.at[:-1].tolist(), self.at[1:].tolist(), strict=True):
            now = alpha[a:b]
            now *= model.start.astype(kind) if before is None else before[: b - a] @ move
            total = now.sum(1)
            scale[a:b] = total
            now /= total[:, None]
            before = now
        return alpha, scale, emission

    def log10(self, scale: np.ndarray) -> np.ndarray:
        """log10 likelihood of each sequence, in its first order."""
        value = np.log10(scale.astype(np.float64))
        total = np.zeros(len(self.size))
        for a, b in zip(self.at[:-1].tolist(), self.at[1:].tolist(), strict=True):
            total[: b - a] += value[a:b]
        out = np.empty_like(total)
        out[self.order] = total
        return out

    def expected(self, model: Model) -> np.ndarray:
        """Log-likelihood, then expected starts, moves and emissions, in one flat array."""
        alpha, scale, weight = self.forward(model, np.float32)  # counts of an iteration need no more
        states, move = len(model.start), model.move.astype(np.float32).T.copy()
        weight /= scale[:, None]
        gamma = alpha.copy()
        after = np.ones((self.active[-1], states), np.float32)  # backward values of the sequences that run at this time
        for t in range(len(self.active) - 1, -1, -1):
            a, b = self.at[t], self.at[t + 1]
            if len(after) < b - a:
                after = np.concatenate([after, np.ones((b - a - len(after), states), np.float32)])
            gamma[a:b] *= after
            weight[a:b] *= after
            if t:
                after = weight[a:b] @ move
        previous = np.arange(self.at[1], len(alpha)) - np.repeat(self.active[:-1], self.active[1:])
        moves = (alpha[previous].T @ weight[self.at[1] :]).astype(np.float64) * model.move
        emitted = np.column_stack([np.bincount(self.codes, gamma[:, k], len(model.emit)) for k in range(states)])
        return np.concatenate([[float(np.log10(scale.astype(np.float64)).sum())], gamma[: self.at[1]].sum(0), moves.ravel(), emitted.ravel()])


def sequences(batches: Iterator[pa.RecordBatch], tokens: int = STEP_TOKENS) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Rows in steps of about so many tokens: rows, codes and lengths."""
    for batch in batches:
        data, offsets = text_bytes(batch.column("codes"))
        for i, j in steps(offsets, 2 * tokens):
            yield batch.slice(i, j - i), np.frombuffer(data[offsets[i] : offsets[j]].tobytes(), "<u2").astype(np.int64), np.diff(offsets[i : j + 1]) // 2


def iterate(training: DataFrame, model: Model, partitions: int) -> np.ndarray:
    """One E-step over all training rows: expected counts, summed across partitions by blocks."""
    spec = training.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for _, codes, length in sequences(batches):
            own = Batch(codes, length).expected(spec.value)
            total = own if total is None else total + own
        if total is not None:
            blocks = [total[k : k + BLOCK].tobytes() for k in range(0, len(total), BLOCK)]
            yield pa.RecordBatch.from_arrays([pa.array(range(len(blocks)), pa.int32()), pa.array(blocks, pa.binary())], names=["block", "value"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, value in zip(batch.column("block").to_pylist(), batch.column("value").to_pylist(), strict=True):
                value = np.frombuffer(value)
                held[block] = held[block] + value if block in held else value
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([v.tobytes() for v in held.values()], pa.binary())], names=["block", "value"])

    parts = training.select("codes").mapInArrow(run, "block int, value binary").repartition(partitions, "block")
    rows = sorted((r["block"], bytes(r["value"])) for r in parts.mapInArrow(add, "block int, value binary").collect())
    return np.concatenate([np.frombuffer(v) for _, v in rows]) if rows else np.zeros(0)


@dataclass
class Trained:
    lexicon: Lexicon
    counts: DataFrame
    model: Model
    history: list[float]  # log10 likelihood of the training codes before each iteration


def prepared(docs: DataFrame, id_column: str, text_column: str, folds: int) -> DataFrame:
    body = docs.select(F.col(id_column).alias("doc_id"), F.coalesce(F.col(text_column), F.lit("")).alias("body"))
    return body.withColumn("train", crc_bucket("doc_id", folds) != 0)


def train(body: DataFrame, *, states: int, iterations: int, coded: int, stay: float) -> tuple[Trained, DataFrame]:
    """A model of the rows (doc_id, body, train) with train true, and all rows encoded, longest first in each part."""
    counts = stored(count_words(body.where("train")))
    lexicon = lexicon_of(counts, body.where("train").count(), coded)
    encoded = stored(encode(body, lexicon).sortWithinPartitions(F.desc("n")))
    model, history = Model.first(lexicon, states, stay), []
    for _ in range(iterations):
        total = iterate(encoded.where("train"), model, 8)
        if not len(total):
            break
        history.append(float(total[0]))
        model = model.improved(total, lexicon)
    return Trained(lexicon, counts, model, history), encoded


def score(trained: Trained, encoded: DataFrame) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` of encoded rows."""
    lexicon, model = trained.lexicon, trained.model
    own_base = lexicon.base(lexicon.count)
    own_base[lexicon.first_class :] = 0.0
    spec = encoded.sparkSession.sparkContext.broadcast((model, own_base, int(lexicon.count[END] > 0), lexicon.first_class))
    names = ["row", "doc_id", "train", "n", "rare"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, base, end_known, first_class = spec.value
        for rows, codes, length in sequences(batches, STEP_TOKENS // 2):
            batch = Batch(codes, length)
            likelihood = batch.log10(batch.forward(held)[1])
            bounds = np.concatenate([[0], np.cumsum(length)])
            known = per_row(((codes >= FIRST) & (codes < first_class)).astype(np.int64), bounds) + end_known
            yield pa.RecordBatch.from_arrays([*(rows.column(x) for x in names), pa.array(likelihood), pa.array(per_row(base[codes], bounds)), pa.array(known, pa.int64())], names=[*names, "coded_score", "coded_base", "coded_known"])

    kind = encoded.schema["doc_id"].dataType.simpleString()
    rows = encoded.withColumn("row", F.monotonically_increasing_id())
    scored = stored(rows.select(*names, "codes").mapInArrow(run, f"row long, doc_id {kind}, train boolean, n long, rare array<struct<word: binary, times: bigint>>, coded_score double, coded_base double, coded_known long"))
    odd = scored.select("row", F.explode("rare").alias("r")).select("row", "r.word", "r.times").join(trained.counts.withColumnRenamed("n", "c"), "word", "left")
    odd = odd.withColumn("class", class_column("word")).join(F.broadcast(lexicon.classes(encoded.sparkSession)), "class")
    c = F.coalesce(F.col("c"), F.lit(0))
    base = F.log10((c + F.lit(BASE_ADD)) / F.lit(lexicon.tokens + BASE_ADD * (lexicon.words + 1)))
    more = odd.groupBy("row").agg(F.sum(F.col("times") * F.log10(lexicon.rare_share(c, F.col("held"), F.col("kinds")))).alias("rare_score"), F.sum(F.col("times") * base).alias("rare_base"), F.sum(F.when(c > 0, F.col("times"))).alias("rare_known"))
    zero = lambda x: F.coalesce(F.col(x), F.lit(0))
    return scored.join(more, "row", "left").select(
        "doc_id",
        (~F.col("train")).alias("held_out"),
        F.col("n").alias("n_tokens"),
        (F.col("coded_known") + zero("rare_known")).alias("n_known"),
        F.lit(lexicon.tokens).cast("long").alias("train_tokens"),
        (F.col("coded_base") + zero("rare_base")).alias("base_score"),
        (F.col("coded_score") + zero("rare_score")).alias("score"),
    )


def score_texts(docs: DataFrame, *, id_column: str = "doc_id", text_column: str = "text", folds: int = 10, states: int = 8, iterations: int = 5, coded: int = CODED, stay: float = 0.9) -> DataFrame:
    """Trains on the rows whose id is not held out and scores every row.

    Null and empty texts are one end token; a null id counts as the text ''; repeated rows each count and keep a row;
    other columns are not read; without training rows the model is uniform over its states and knows only ends and classes;
    an empty table has no rows. Every iteration reads every training token.
    """
    trained, encoded = train(prepared(docs, id_column, text_column, folds), states=states, iterations=iterations, coded=coded, stay=stay)
    return score(trained, encoded)
