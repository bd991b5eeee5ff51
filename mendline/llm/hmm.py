r"""Operator 1: a hidden Markov language model, trained by Baum-Welch and scored by the scaled forward recursion.

Tokens are the words of a text (A-Z lowered) and one end. States emit word classes: the `LISTED` most frequent training
words and the end are classes of their own, every other word belongs to one of `SUFFIXES` classes by its last three
bytes; within such a class a word has its add-half share of the class's training count, an unseen one half a count. So
log P(text) = log P(class string) by the forward recursion + the sum of log P(word | class), which is exact.

Word counts cover all training texts and stay distributed: only a fixed number of frequent words is broadcast, the rest
is joined by word. Each Baum-Welch round adds expected counts per partition and class; the sums (classes x states numbers,
whatever the data) make the next model. Texts are trained on whole: the forward recursion keeps its states at the ends of runs of `HELD` tokens only,
and the backward one computes the states between again, so memory is bounded without a cut.

Defined results: a null or empty text is one end token; null ids count as training rows; texts of any length are scored
whole; repeated rows and ids are scored row by row; extra columns don't matter; with no training text every count is 0 and
scores follow from the smoothing alone; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_slices, byte_texts, byte_words, materialize, read_table

STATES = 8
ROUNDS = 6
#: Words whose counts are broadcast, and how many of them are classes of their own.
FREQUENT, LISTED, SUFFIXES = 1 << 16, 1 << 12, 1 << 10
END = b"\n"
END_CLASS = LISTED
CLASSES = LISTED + 1 + SUFFIXES
#: Tokens whose states are held at a time, and texts that run side by side.
HELD, LANES = 1 << 17, 512
#: Tokens between two scalings of the forward recursion: emissions are above 10^-25 up to some 10^13 tokens, so the states stay far above the least double.
SCALED = 8
#: Bytes of class strings that a task holds at once.
GATHERED = 8 << 20
FLUSH = 200_000
#: Weight of the unigram in each state's emissions, and of an even share in transitions.
PRIOR, TRANS_PRIOR = 50.0, 1.0


def suffix_class(word: bytes) -> int:
    return zlib.crc32(word[-3:]) % SUFFIXES


@dataclass
class Lexicon:
    """What is broadcast of the training counts; every part has a fixed most size."""

    words: dict[bytes, int] = field(default_factory=dict)  # frequent word -> rank
    counts: np.ndarray = field(default_factory=lambda: np.zeros(0))
    classes: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    class_words: np.ndarray = field(default_factory=lambda: np.zeros(SUFFIXES))
    class_total: np.ndarray = field(default_factory=lambda: np.zeros(SUFFIXES))
    end_count: int = 0
    total: int = 0
    distinct: int = 0

    @property
    def class_norm(self) -> np.ndarray:
        return self.class_total + 0.5 * (self.class_words + 1)

    def unigram(self) -> np.ndarray:
        """Smoothed class probabilities."""
        seen = np.concatenate([np.zeros(LISTED), [self.end_count], self.class_total])
        listed = self.counts[:LISTED]
        seen[: len(listed)] = listed
        return (seen + 0.5) / (seen.sum() + 0.5 * CLASSES)


def with_held_out(docs: DataFrame) -> DataFrame:
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 1, F.lit(False))
    return docs.select("doc_id", "text", held.alias("held_out"))


def word_counts(train: DataFrame, text: str = "text") -> DataFrame:
    """(word binary, c long) over all rows: counted in bounded pieces per task, then summed by word."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], ["word", "n"])

        for part in bounded_slices(batches, text):
            for t in byte_texts(part, text):
                seen.update(byte_words(t))
            seen[END] += part.num_rows
            if len(seen) > FLUSH:
                yield out()
                seen.clear()
        if seen:
            yield out()

    return train.select(text).mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("c"))


def lexicon(counts: DataFrame) -> Lexicon:
    """Totals, the most frequent words and the suffix classes' sums."""
    total, distinct, ends = counts.agg(F.sum("c"), F.count("*"), F.sum(F.when(F.col("word") == F.lit(END), F.col("c")))).first()
    words = counts.where(F.col("word") != F.lit(END))
    # words are frequent from a count on (in steps of a sixteenth of a doubling), so that at most FREQUENT of them come here
    step = F.floor(F.log2("c") * 16).cast("int")
    room, least = FREQUENT, None
    for at, n in sorted(words.groupBy(step.alias("s")).count().collect(), reverse=True):  # some hundred steps
        if n > room:
            break
        room, least = room - n, at
    top = words.where(step >= least).collect() if least is not None else []
    top.sort(key=lambda r: (-r["c"], bytes(r["word"])))
    lex = Lexicon(total=total or 0, distinct=distinct, end_count=ends or 0)
    lex.words = {bytes(r[0]): i for i, r in enumerate(top)}
    lex.counts = np.array([r[1] for r in top], dtype=np.float64)
    lex.classes = np.array([i if i < LISTED else LISTED + 1 + suffix_class(bytes(r[0])) for i, r in enumerate(top)], dtype=np.int64)
    by_class = words.groupBy((F.crc32(F.substring("word", -3, 3)) % SUFFIXES).alias("k")).agg(F.sum("c"), F.count("*")).collect()  # SUFFIXES rows
    for k, c, n in by_class:
        lex.class_total[k], lex.class_words[k] = c, n
    for word, i in lex.words.items():
        if i < LISTED:
            lex.class_total[suffix_class(word)] -= lex.counts[i]
            lex.class_words[suffix_class(word)] -= 1
    return lex


class Ranks(dict):
    """Word -> rank, or FREQUENT + suffix class; unlisted words are remembered in bounded number."""

    def __init__(self, words: dict[bytes, int], most: int = 300_000):
        super().__init__(words)
        self.words, self.most = words, most + len(words)

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
            self.update(self.words)
        got = self[word] = FREQUENT + suffix_class(word)
        return got


SEQUENCES = "row_id long, doc_id {id}, held_out boolean, n_tokens long, n_known long, base double, inner double, classes binary, rare array<binary>, rare_n array<int>"


def sequences(docs: DataFrame, lex: Lexicon) -> DataFrame:
    """Each row's class string, the sums of its frequent words, and its rare words with their numbers."""
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(lex)  # at most FREQUENT words
    frame = with_held_out(docs).withColumn("row_id", F.monotonically_increasing_id())
    schema = SEQUENCES.format(id=docs.schema["doc_id"].dataType.simpleString())

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lex = shared.value
        ranks = Ranks(lex.words)
        log_c = np.log10(lex.counts + 0.5)
        log_norm = np.log10(lex.class_norm)
        in_class = np.where(lex.classes > END_CLASS, log_c - log_norm[np.maximum(lex.classes - END_CLASS - 1, 0)], 0.0)
        log_end, known_end = np.log10(lex.end_count + 0.5), int(lex.end_count > 0)
        end = np.array([END_CLASS], np.uint16)
        for part in bounded_slices(batches, "text"):
            out: list[list] = [[] for _ in range(7)]
            for t in byte_texts(part, "text"):
                words = byte_words(t)
                at = np.fromiter(map(ranks.__getitem__, words), np.int64, len(words))
                rare = np.flatnonzero(at >= FREQUENT)
                freq = at[at < FREQUENT]
                classes = at + (END_CLASS + 1 - FREQUENT)
                if len(freq):
                    classes[at < FREQUENT] = lex.classes[freq]
                rest = Counter([words[i] for i in rare.tolist()])
                row = (len(words) + 1, len(freq) + known_end, float(log_c[freq].sum() + log_end), float(in_class[freq].sum() - log_norm[at[rare] - FREQUENT].sum()), np.concatenate([classes.astype(np.uint16), end]).tobytes(), list(rest), list(rest.values()))
                for col, x in zip(out, row):
                    col.append(x)
            kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.binary(), pa.list_(pa.binary()), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([part.column("row_id"), part.column("doc_id"), part.column("held_out"), *[pa.array(c, k) for c, k in zip(out, kinds)]], ["row_id", "doc_id", "held_out", "n_tokens", "n_known", "base", "inner", "classes", "rare", "rare_n"])

    return frame.mapInArrow(code, schema)


@dataclass
class Model:
    start: np.ndarray  # S
    move: np.ndarray  # S x S
    emit: np.ndarray  # CLASSES x S


def first_model(lex: Lexicon, states: int = STATES, seed: int = 7) -> Model:
    """Sticky transitions, and unigram emissions shaken apart by seeded noise."""
    rng = np.random.default_rng(seed)
    emit = lex.unigram()[:, None] * np.exp(rng.normal(0, 0.8, (CLASSES, states)))
    move = np.full((states, states), 0.2 / max(states - 1, 1)) + np.eye(states) * (0.8 - 0.2 / max(states - 1, 1))
    return Model(np.full(states, 1 / states), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def forward_log10(flat: np.ndarray, start: np.ndarray, lengths: np.ndarray, model: Model) -> np.ndarray:
    """log10 probability of each class string flat[start : start + length] by the scaled forward recursion."""
    order = np.argsort(-lengths, kind="stable")
    at, left = start[order], lengths[order]
    total = np.zeros(len(order))
    alive = len(order) - np.searchsorted(left[::-1], np.arange(int(left[0]) + 1 if len(left) else 0), side="right")
    alpha, ones = None, np.ones(len(model.start))
    for t, (n, going) in enumerate(zip(alive.tolist(), alive[1:].tolist())):
        emitted = np.take(model.emit, flat[at[:n] + t], axis=0)
        alpha = (model.start if alpha is None else alpha[:n] @ model.move) * emitted
        if t % SCALED == SCALED - 1:
            scale = alpha @ ones
            alpha /= scale[:, None]
            total[:n] += np.log10(scale)
        if going < n:
            total[going:n] += np.log10(alpha[going:n] @ ones)
    out = np.empty(len(order))
    out[order] = total
    return out


def expected_counts(flat: np.ndarray, start: np.ndarray, lengths: np.ndarray, model: Model, held: int = HELD) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Baum-Welch counts of start states, transitions and emissions over whole class strings. The states of some `held` tokens, a run, are
    kept at a time: the forward recursion passes the ends of runs on, the backward one takes the runs from the last to the first."""
    order = np.argsort(-lengths, kind="stable")
    at, left = start[order], lengths[order]
    longest, S = int(left[0]), len(model.start)
    alive = len(order) - np.searchsorted(left[::-1], np.arange(longest + 1), side="right")
    ones = np.ones(S)
    full = np.cumsum(alive[:longest]) // held
    cuts = [0, *(np.flatnonzero(np.diff(full)) + 1).tolist(), longest]

    def ahead_from(lo: int, hi: int, alpha: np.ndarray | None):
        """The recursion over one run, from the states before it: symbols, their emissions (over the scale, where there is one) and states,
        token by token with the texts of each token side by side, and how many texts each token has."""
        counts = alive[lo:hi]
        ends = np.cumsum(counts)
        lane = np.arange(ends[-1]) - np.repeat(ends - counts, counts)
        symbols = np.take(flat, np.take(at, lane) + np.repeat(np.arange(lo, hi), counts))
        emitted = np.take(model.emit, symbols, axis=0)
        alphas = np.empty_like(emitted)
        i = 0
        for t, j in enumerate(ends.tolist(), lo):
            now = alphas[i:j]
            if alpha is None:
                now[:] = model.start
            else:
                np.matmul(alpha[: j - i], model.move, out=now)
            now *= emitted[i:j]
            if t % SCALED == SCALED - 1:
                scale = (now @ ones)[:, None]
                now /= scale
                emitted[i:j] /= scale
            alpha, i = now, j
        return symbols, emitted, alphas, counts

    borders: list[np.ndarray | None] = [None]
    for lo, hi in zip(cuts, cuts[1:-1]):
        _, _, alphas, counts = ahead_from(lo, hi, borders[-1])
        borders.append(alphas[len(alphas) - counts[-1] :].copy())
    moves, emits, starts = np.zeros((S, S)), np.zeros((CLASSES, S)), np.zeros(S)
    ahead = np.zeros((0, S))  # what the next token gives to the states before it
    back = np.ascontiguousarray(model.move.T)
    for first in range(len(borders) - 1, -1, -1):
        symbols, emitted, alphas, counts = ahead_from(cuts[first], cuts[first + 1], borders[first])
        betas = np.empty_like(alphas)
        ends = np.cumsum(counts)
        moves += alphas[ends[-1] - counts[-1] :][: len(ahead)].T @ ahead
        for i, j in zip((ends - counts)[::-1].tolist(), ends[::-1].tolist()):
            n = i + len(ahead)
            np.matmul(ahead, back, out=betas[i:n])
            if n < j:  # texts that end here: the states of their last token add up to one
                betas[n:j] = (1 / (alphas[n:j] @ ones))[:, None]
            ahead = emitted[i:j]
            ahead *= betas[i:j]
        # each token's states with what the next token of the same text gives
        moves += np.take(alphas, np.arange(counts[0], ends[-1]) - np.repeat(counts[:-1], counts[1:]), axis=0).T @ emitted[counts[0] :]
        alphas *= betas
        emits += np.stack([np.bincount(symbols, weights, CLASSES) for weights in np.ascontiguousarray(alphas.T)], 1)
        if first == 0:
            starts = alphas[: counts[0]].sum(0)
    return starts, moves * model.move, emits


def batch_strings(strings: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(flat classes, starts, lengths) of class strings."""
    lengths = np.array([len(b) // 2 for b in strings], np.int64)
    return np.frombuffer(b"".join(strings), np.uint16).astype(np.int64), np.cumsum(lengths) - lengths, lengths


def baum_welch_round(train: DataFrame, model: Model) -> dict[int, np.ndarray]:
    """Counts by key over all training rows: class >= 0, -1 start, -2-s transitions from state s."""
    S = len(model.start)
    shared = train.sparkSession.sparkContext.broadcast(model)  # CLASSES x STATES numbers

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        starts, moves, emits = np.zeros(S), np.zeros((S, S)), np.zeros((CLASSES, S))
        held: list[bytes] = []
        size = 0

        def counted() -> None:
            nonlocal starts, moves, emits, held, size
            flat, start, lengths = batch_strings(held)
            by_length = np.argsort(-lengths, kind="stable")
            for lo in range(0, len(by_length), LANES):
                some = by_length[lo : lo + LANES]
                a, b, c = expected_counts(flat, start[some], lengths[some], model)
                starts, moves, emits = starts + a, moves + b, emits + c
            held, size = [], 0

        # many texts at a time, so that the longest ones run side by side
        for batch in batches:
            for string in batch.column("classes").to_pylist():
                held.append(string)
                size += len(string)
                if size > GATHERED:
                    counted()
        if held:
            counted()
        table = np.concatenate([moves[::-1], [starts], emits])
        keys = np.arange(-1 - S, CLASSES)
        used = table.sum(1) > 0
        if used.any():
            yield pa.RecordBatch.from_arrays([pa.array(keys[used]), *[pa.array(table[used, s]) for s in range(S)]], ["key", *[f"v{s}" for s in range(S)]])

    rows = train.select("classes").mapInArrow(count, "key long, " + ", ".join(f"v{s} double" for s in range(S)))
    summed = rows.groupBy("key").agg(*[F.sum(f"v{s}") for s in range(S)]).collect()  # CLASSES + S + 1 rows
    return {r[0]: np.array(r[1:]) for r in summed}


def next_model(counts: dict[int, np.ndarray], lex: Lexicon, states: int) -> Model:
    unigram = lex.unigram()
    none = np.zeros(states)
    emit = np.array([counts.get(c, none) for c in range(CLASSES)]) + PRIOR * unigram[:, None]
    move = np.array([counts.get(-2 - s, none) for s in range(states)]) + TRANS_PRIOR / states
    start = counts.get(-1, none) + TRANS_PRIOR / states
    return Model(start / start.sum(), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def train_model(train: DataFrame, lex: Lexicon, states: int = STATES, rounds: int = ROUNDS) -> Model:
    model = first_model(lex, states)
    for _ in range(rounds):
        model = next_model(baum_welch_round(train, model), lex, states)
    return model


def forward_scores(coded: DataFrame, model: Model) -> DataFrame:
    """coded + forward: log10 probability of the class string."""
    shared = coded.sparkSession.sparkContext.broadcast(model)
    kept = [c for c in coded.columns if c not in ("classes", "rare", "rare_n")]
    schema = T.StructType([*(f for f in coded.schema if f.name in kept), T.StructField("forward", T.DoubleType())])

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in bounded_slices(batches, "classes", 8 << 20):
            done = forward_log10(*batch_strings(part.column("classes").to_pylist()), shared.value)
            yield pa.RecordBatch.from_arrays([*[part.column(c) for c in kept], pa.array(done)], [*kept, "forward"])

    return coded.select(*kept, "classes").mapInArrow(score, schema)


def score_documents(docs: DataFrame, states: int = STATES, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row."""
    counts = materialize(word_counts(with_held_out(docs).where(~F.col("held_out"))), "word-counts")
    lex = lexicon(counts)
    coded = materialize(sequences(docs, lex), "sequences")
    model = train_model(coded.where(~F.col("held_out")), lex, states, rounds)
    rare = coded.select("row_id", F.inline(F.arrays_zip("rare", "rare_n"))).withColumnRenamed("rare", "word")
    c = F.coalesce(F.col("c"), F.lit(0))
    sums = rare.join(counts, "word", "left").groupBy("row_id").agg(F.sum(F.col("rare_n") * F.log10(c + 0.5)).alias("rare_log"), F.sum(F.when(c > 0, F.col("rare_n")).otherwise(0)).alias("rare_known"))
    scored = forward_scores(coded, model).join(sums, "row_id", "left")
    rare_log = F.coalesce("rare_log", F.lit(0.0))
    norm = float(np.log10(lex.total + 0.5 * (lex.distinct + 1)))
    return scored.select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("n_known") + F.coalesce("rare_known", F.lit(0))).cast("long").alias("n_known"),
        F.lit(lex.total).cast("long").alias("train_tokens"),
        (F.col("base") + rare_log - F.col("n_tokens") * norm).alias("base_score"),
        (F.col("forward") + F.col("inner") + rare_log).alias("score"),
    )


def op1_hmm_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(read_table(spark, sf_dir, "documents"))


QUERIES = {"op1_hmm_lm": op1_hmm_lm}
ORACLE_SQL: dict[str, str] = {}
