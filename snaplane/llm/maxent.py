"""Hashed maximum-entropy language model with a class-factored softmax.

Tokens are ASCII-lower-cased words and one end per text. Counts of all training words are
exact. An event is a frequent word, the end, or a bucket of the other words by their last
three bytes; events, ordered by frequency, form classes of equal size. The probability of an
event is that of its class times that of its place in the class, both softmaxes over sums of
hashed feature rows: the last event, two skips (second and third last), and the last two
together. A word in a bucket has its smoothed share of the bucket's count.

Training is by gradient updates that all tasks compute together. The first update takes the
gradient over every position of every training text at the frequency model, where expected
counts follow from counts alone. Then documents are dealt to ROUNDS by a hash of their id,
and each round sends the weights to all tasks, adds up observed and expected counts of its
positions, and moves every weight by its gradient over the curvature bound that the two
counts give. Every position so enters the first update and one more. Sums are kept in double
precision and the steps are smooth in them, so the layout of the input does not matter.

Words beyond the 2**18 commonest are looked up by a join, so no table that grows with the
vocabulary is broadcast.

Rules for special input: null and empty texts hold just the end token; without training
documents every word is unseen and the model is uniform over events; repeated rows are
scored each by itself; only doc_id and text are looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from snaplane.llm import textvec as tv
from snaplane.session import Scratch

WIDTH = 32
CLASSES = 32
EVENTS = WIDTH * CLASSES
BUCKETS = 256
START = EVENTS
PAIR_ROWS = 1 << 13
WORD_ROWS = 1 << 16
CLASS_ROWS = 3 * (EVENTS + 1) + PAIR_ROWS
FEATURES = 4
HOT_WORDS = 1 << 18
CHUNK_ROWS = 512
BLOCK = 2048
GRADIENT_BLOCK = 1 << 16
ROUNDS = 4
FIRST_STEP, STEP = 1.4, 0.8
PRIOR = 8.0
SMOOTHING = 0.1
END_HASH = np.uint64(0x0E0F0E0F0E0F0E0F)


@dataclass
class Tokens:
    """Tokens of some documents: word hash, bucket, document, and start of each document."""

    hash: np.ndarray
    bucket: np.ndarray
    row: np.ndarray
    first: np.ndarray


def tokenize(raw: np.ndarray, offs: np.ndarray, i: int, j: int) -> Tokens:
    words = tv.split_words(raw, offs, i, j)
    rows = j - i
    size = len(words.start) + rows
    first = words.first + np.arange(rows + 1)
    at_end = first[1:] - 1
    is_word = np.ones(size, bool)
    is_word[at_end] = False
    h = np.full(size, END_HASH, tv.U64)
    h[is_word] = tv.word_hashes(words)
    bucket = np.full(size, -1, np.int64)
    if len(words.start):
        value = np.zeros(len(words.start), np.uint64)
        for back in (1, 2, 3):
            at = words.end - back
            inside = at >= words.start
            value = value * np.uint64(257) + np.where(inside, words.data[np.maximum(at, 0)].astype(np.uint64) + np.uint64(1), np.uint64(0))
        bucket[is_word] = (tv.mix(value) % np.uint64(BUCKETS)).astype(np.int64)
    return Tokens(h, bucket, np.repeat(np.arange(rows), np.diff(first)), first)


@dataclass
class Vocabulary:
    """Events and the counts of common words. Arrays of hashes are sorted."""

    event_hash: np.ndarray
    event_id: np.ndarray
    bucket_id: np.ndarray
    bucket_mass: np.ndarray
    frequency: np.ndarray
    hot_hash: np.ndarray
    hot_count: np.ndarray
    total: int = 0
    distinct: int = 0

    @property
    def end(self) -> int:
        """The event of the end of a text."""
        return int(self.event_id[np.searchsorted(self.event_hash, END_HASH)])

    @property
    def denominator(self) -> float:
        return self.total + SMOOTHING * (self.distinct + 1)

    def events(self, tokens: Tokens) -> tuple[np.ndarray, np.ndarray]:
        """Event of each token, and whether the token is an event of its own."""
        own = np.zeros(len(tokens.hash), bool)
        ids = self.bucket_id[tokens.bucket]
        if len(self.event_hash):
            at = np.minimum(np.searchsorted(self.event_hash, tokens.hash), len(self.event_hash) - 1)
            own = self.event_hash[at] == tokens.hash
            ids = np.where(own, self.event_id[at], ids)
        return ids.astype(np.int64), own


def build_vocabulary(hot: list[tuple[int, int, int]], bucket_sums: dict[int, tuple[int, int]], total: int, distinct: int) -> Vocabulary:
    """``hot``: (hash, bucket, count) of common words. ``bucket_sums``: (words, count) of all words by bucket, -1 for the end."""
    end = int(END_HASH.astype(np.int64))
    best = sorted((w for w in hot if w[0] != end), key=lambda w: (-w[2], w[0]))[: EVENTS - BUCKETS - 1]
    mass = np.full(BUCKETS, SMOOTHING)
    rest = np.zeros(BUCKETS)
    for b, (words, count) in bucket_sums.items():
        if b >= 0:
            mass[b] += count + SMOOTHING * words
            rest[b] += count
    for _, b, c in best:
        mass[b] -= c + SMOOTHING
        rest[b] -= c
    mass = np.maximum(mass, SMOOTHING)
    pool = [(float(c), ("word", h)) for h, _, c in best] + [(float(rest[b]) + SMOOTHING, ("bucket", b)) for b in range(BUCKETS)]
    pool.append((float(bucket_sums.get(-1, (0, 0))[1]) + SMOOTHING, ("word", end)))
    pool.sort(key=lambda p: (-p[0], str(p[1])))
    frequency = np.zeros(EVENTS)
    bucket_id, words = np.zeros(BUCKETS, np.int64), []
    for k, (freq, (kind, name)) in enumerate(pool):
        frequency[k] = freq
        if kind == "bucket":
            bucket_id[name] = k
        else:
            words.append((name, k))
    names = np.array([w for w, _ in words], np.int64).view(np.uint64)
    order = np.argsort(names)
    hh = np.array([w[0] for w in hot], np.int64).view(np.uint64)
    ho = np.argsort(hh)
    return Vocabulary(names[order], np.array([k for _, k in words], np.int64)[order], bucket_id, mass, frequency, hh[ho], np.array([w[2] for w in hot], np.int64)[ho], total, distinct)


@dataclass
class MaxEnt:
    """Biases by class and by place, and the two hashed weight tables."""

    class_bias: np.ndarray
    place_bias: np.ndarray
    classes: np.ndarray = field(default_factory=lambda: np.zeros((CLASS_ROWS, WIDTH), np.float32))
    places: np.ndarray = field(default_factory=lambda: np.zeros((WORD_ROWS, WIDTH), np.float32))

    @staticmethod
    def from_frequencies(frequency: np.ndarray) -> MaxEnt:
        f = (frequency + 1e-6).reshape(CLASSES, WIDTH)
        return MaxEnt(np.log(f.sum(1) / f.sum()).astype(np.float32), np.log(f / f.sum(1, keepdims=True)).astype(np.float32))


def contexts(events: np.ndarray, end: int, skip: int = 0) -> np.ndarray:
    """Feature rows in the class table of each event after the first ``skip``: one column per feature.

    ``events`` holds whole texts one after another; each stops with ``end``.
    """
    n = len(events)
    back, inside = [], np.ones(n, bool)
    for d in (1, 2, 3):
        e = np.full(n, end, np.int64)
        e[d:] = events[: max(0, n - d)]
        inside &= e != end
        back.append(np.where(inside, e, START)[skip:])
    pair = (tv.mix((back[0] * 2048 + back[1]).astype(np.uint64)) % np.uint64(PAIR_ROWS)).astype(np.int64)
    step = EVENTS + 1
    return np.stack([back[0], step + back[1], 2 * step + back[2], 3 * step + pair], axis=1)


def place_rows(rows: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """Feature rows in the table of places within classes."""
    return (tv.mix((rows * CLASSES + classes[:, None]).astype(np.uint64)) % np.uint64(WORD_ROWS)).astype(np.int64)


def _exp_logits(table: np.ndarray, rows: np.ndarray, bias: np.ndarray, target: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Exponentials of each row's logits up to a factor, their sums, and the target's log probability."""
    logits = np.take(table, rows[:, 0], axis=0)
    for k in range(1, FEATURES):
        logits += np.take(table, rows[:, k], axis=0)
    logits += bias
    at = logits[np.arange(len(logits)), target]
    with np.errstate(over="ignore"):
        out = np.exp(logits)
        sums = out.sum(1)
    if not (sums.min() > 1e-30 and sums.max() < 1e30):  # too far out for single precision: shift by the largest
        top = logits.max(1)
        out = np.exp(logits - top[:, None])
        sums, at = out.sum(1), at - top
    return out, sums, at - np.log(sums)


def log_probability(model: MaxEnt, events: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Natural log probability of each event in its context."""
    out = np.empty(len(events))
    for a in range(0, len(events), BLOCK):
        e, r = events[a : a + BLOCK], rows[a : a + BLOCK]
        classes = e // WIDTH
        first = _exp_logits(model.classes, r, model.class_bias, classes)[2]
        second = _exp_logits(model.places, place_rows(r, classes), model.place_bias[classes], e % WIDTH)[2]
        out[a : a + BLOCK] = first.astype(np.float64) + second
    return out


class CountTables:
    """Observed counts by feature row and outcome, and what is expected of them, for both tables."""

    def __init__(self) -> None:
        self.observed = {"c": np.zeros(CLASS_ROWS * WIDTH, np.int64), "p": np.zeros(WORD_ROWS * WIDTH, np.int64)}
        self.expected = {"c": np.zeros((WIDTH, CLASS_ROWS)), "p": np.zeros((WIDTH, WORD_ROWS))}

    def count(self, rows: np.ndarray, wide: np.ndarray, classes: np.ndarray, places: np.ndarray) -> None:
        for name, at, target in (("c", rows, classes), ("p", wide, places)):
            self.observed[name] += np.bincount((at * WIDTH + target[:, None]).ravel(), minlength=len(self.observed[name]))

    def expect(self, name: str, table: np.ndarray, rows: np.ndarray, bias: np.ndarray) -> None:
        """Add each position's probabilities to all its feature rows."""
        share = np.empty((WIDTH, len(rows)))
        for a in range(0, len(rows), BLOCK):
            at = slice(a, a + BLOCK)
            out, sums, _ = _exp_logits(table, rows[at], bias[at] if bias.ndim == 2 else bias, np.zeros(len(rows[at]), np.int64))
            share[:, at] = (out / sums[:, None]).T
        flat, into = rows.T.ravel(), self.expected[name]
        for k in range(WIDTH):
            into[k] += np.bincount(flat, np.tile(share[k], FEATURES), into.shape[1])

    def add(self, model: MaxEnt, rows: np.ndarray, events: np.ndarray) -> None:
        classes, places = events // WIDTH, events % WIDTH
        wide = place_rows(rows, classes)
        self.count(rows, wide, classes, places)
        self.expect("c", model.classes, rows, model.class_bias)
        self.expect("p", model.places, wide, model.place_bias[classes])

    def add_first(self, model: MaxEnt, rows: np.ndarray, events: np.ndarray) -> None:
        """As ``add`` for a model without weights. Expected counts are kept as counts of classes until ``settle_first``."""
        classes = events // WIDTH
        wide = place_rows(rows, classes)
        self.count(rows, wide, classes, events % WIDTH)
        self.expected["p"] += np.bincount((wide + WORD_ROWS * classes[:, None]).ravel(), minlength=WIDTH * WORD_ROWS).reshape(WIDTH, WORD_ROWS)

    def settle_first(self, model: MaxEnt) -> None:
        seen = self.observed["c"].reshape(-1, WIDTH).sum(1)
        self.expected["c"] = np.exp(model.class_bias.astype(np.float64))[:, None] * seen
        self.expected["p"] = np.exp(model.place_bias.astype(np.float64)).T @ self.expected["p"]


def step(observed: np.ndarray, expected: np.ndarray, rate: float) -> np.ndarray:
    """The gradient of the log likelihood, each coordinate over its observed and expected count."""
    return rate * (observed - expected) / (observed + expected + PRIOR)


def _count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    def flush(held: list[Tokens]) -> pa.RecordBatch:
        h, at, n = np.unique(np.concatenate([t.hash for t in held]), return_index=True, return_counts=True)
        b = np.concatenate([t.bucket for t in held])[at]
        return pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(b.astype(np.int32)), pa.array(n)], names=["h", "b", "c"])

    held, size = [], 0
    for batch in batches:
        raw, offs = tv.text_buffers(batch.column("text"))
        for i, j in tv.row_chunks(offs):
            held.append(tokenize(raw, offs, i, j))
            size += len(held[-1].hash)
            if size > 3_000_000:
                yield flush(held)
                held, size = [], 0
    if size:
        yield flush(held)


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text"))


def count_words(texts: DataFrame, work: Scratch) -> DataFrame:
    """(h, b, c): hash, bucket and exact count of every token."""
    return work.save(texts.select("text").mapInArrow(_count_batches, "h long, b int, c long").groupBy("h").agg(F.min("b").alias("b"), F.sum("c").alias("c")), "counts")


def fit_vocabulary(counts: DataFrame) -> Vocabulary:
    sums = {r["b"]: (r["n"], r["c"]) for r in counts.groupBy("b").agg(F.count(F.lit(1)).alias("n"), F.sum("c").alias("c")).collect()}
    band = F.floor(F.log2(F.col("c").cast("double")) * 8).cast("int")
    sizes = {r["g"]: r["n"] for r in counts.groupBy(band.alias("g")).agg(F.count(F.lit(1)).alias("n")).collect()}
    least, held = 0, 0
    for g in sorted(sizes, reverse=True):
        held += sizes[g]
        if held > HOT_WORDS:
            least = g + 1
            break
    hot = counts.where((band >= least) | (F.col("h") == int(END_HASH.astype(np.int64)))).select("h", "b", "c").toArrow()
    rows = list(zip(*(hot.column(k).to_pylist() for k in ("h", "b", "c")), strict=True))
    return build_vocabulary(rows, sums, sum(c for _, c in sums.values()), sum(n for n, _ in sums.values()))


def _event_batches(vocabulary: Vocabulary):
    """(round, events): events of whole texts one after another, as 16-bit numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for turn in np.unique(batch.column("round").to_numpy()):
                mine = batch.filter(pc.equal(batch.column("round"), pa.scalar(turn, batch.column("round").type)))
                raw, offs = tv.text_buffers(mine.column("text"))
                for i, j in tv.row_chunks(offs, 1 << 18):
                    events, _ = vocabulary.events(tokenize(raw, offs, i, j))
                    yield pa.RecordBatch.from_arrays([pa.array([turn], pa.int32()), pa.array([events.astype("<u2").tobytes()], pa.binary())], names=["round", "events"])

    return run


def _event_blocks(batches: Iterator[pa.RecordBatch], end: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Feature rows and events, about GRADIENT_BLOCK at a time, of rows of whole texts."""
    held, size = [], 0

    def blocks() -> Iterator[tuple[np.ndarray, np.ndarray]]:
        events = np.concatenate(held).astype(np.int64)
        for a in range(0, len(events), GRADIENT_BLOCK):
            lead = min(a, 3)
            yield contexts(events[a - lead : a + GRADIENT_BLOCK], end, lead), events[a : a + GRADIENT_BLOCK]

    for batch in batches:
        for row in batch.column("events"):
            held.append(np.frombuffer(row.as_buffer(), "<u2"))
            size += len(held[-1])
            if size >= GRADIENT_BLOCK:
                yield from blocks()
                held, size = [], 0
    if size:
        yield from blocks()


SUMS = "name string, at int, rows binary, observed binary, expected binary"


def _sum_batches(model: MaxEnt, end: int, first: bool):
    """Counts of a task's positions, by chunks of feature rows that it has seen."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = CountTables()
        add = tables.add_first if first else tables.add
        for rows, events in _event_blocks(batches, end):
            add(model, rows, events)
        if first:
            tables.settle_first(model)
        for name in ("c", "p"):
            observed = tables.observed[name].reshape(-1, WIDTH)
            for at in range(0, len(observed), CHUNK_ROWS):
                part = observed[at : at + CHUNK_ROWS]
                seen = np.flatnonzero(part.any(1))
                if len(seen):
                    expected = tables.expected[name][:, at + seen].T
                    values = (seen.astype("<u2"), part[seen].astype("<u4"), expected.astype("<f4"))
                    yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([at], pa.int32()), *[pa.array([np.ascontiguousarray(v).tobytes()], pa.binary()) for v in values]], names=["name", "at", "rows", "observed", "expected"])

    return run


def _step_of_chunk(rate: float):
    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        observed, expected = np.zeros((CHUNK_ROWS, WIDTH)), np.zeros((CHUNK_ROWS, WIDTH))
        for batch in batches:
            for rows, o, e in zip(batch.column("rows"), batch.column("observed"), batch.column("expected"), strict=True):
                at = np.frombuffer(rows.as_buffer(), "<u2")
                observed[at] += np.frombuffer(o.as_buffer(), "<u4").reshape(-1, WIDTH)
                expected[at] += np.frombuffer(e.as_buffer(), "<f4").reshape(-1, WIDTH)
        move = step(observed, expected, rate).astype("<f4")
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()]), pa.array([key[1].as_py()], pa.int32()), pa.array([move.tobytes()], pa.binary())], names=["name", "at", "move"])

    return run


def update(model: MaxEnt, events: DataFrame, end: int, first: bool) -> None:
    """One gradient update from all rows of ``events``; the driver receives the steps, of the model's size."""
    sums = events.select("events").mapInArrow(_sum_batches(model, end, first), SUMS)
    moves = sums.groupBy("name", "at").applyInArrow(_step_of_chunk(FIRST_STEP if first else STEP), "name string, at int, move binary").toArrow()
    for name, at, move in zip(*(moves.column(c).to_pylist() for c in ("name", "at", "move")), strict=True):
        table = model.classes if name == "c" else model.places
        part = table[at : at + CHUNK_ROWS]
        part += np.frombuffer(move, "<f4").reshape(-1, WIDTH)[: len(part)]


def fit_maxent(texts: DataFrame, vocabulary: Vocabulary, work: Scratch, rounds: int = ROUNDS) -> MaxEnt:
    """The model of (doc_id, text): one update over all positions, then one per round over the round's."""
    dealt = texts.select(F.pmod(F.xxhash64("doc_id"), F.lit(rounds)).cast("int").alias("round"), "text")
    events = work.save(dealt.mapInArrow(_event_batches(vocabulary), "round int, events binary"), "events", "round")
    model = MaxEnt.from_frequencies(vocabulary.frequency)
    update(model, events, vocabulary.end, True)
    for turn in range(rounds):
        update(model, events.where(F.col("round") == turn), vocabulary.end, False)
    work.free("events")
    return model


PARTIAL = "doc_id long, n_tokens long, known long, base double, score double, n_rare long, rare array<long>, times array<int>"


def _score_batches(model: MaxEnt, vocabulary: Vocabulary):
    ln10 = np.log(10.0)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        log_mass = np.log10(vocabulary.bucket_mass)
        log_all = np.log10(vocabulary.denominator)
        hot_log = np.log10(vocabulary.hot_count + SMOOTHING)
        for batch in batches:
            raw, offs = tv.text_buffers(batch.column("text"))
            ids = batch.column("doc_id")
            for i, j in tv.row_chunks(offs, 1 << 17):
                rows = j - i
                tokens = tokenize(raw, offs, i, j)
                events, own = vocabulary.events(tokens)
                lp = log_probability(model, events, contexts(events, vocabulary.end)) / ln10
                if len(vocabulary.hot_hash):
                    at = np.minimum(np.searchsorted(vocabulary.hot_hash, tokens.hash), len(vocabulary.hot_hash) - 1)
                    hot = vocabulary.hot_hash[at] == tokens.hash
                    log_count = np.where(hot, hot_log[at], 0.0)
                else:
                    hot, log_count = np.zeros(len(events), bool), np.zeros(len(events))
                inner = ~own
                lp[inner] += log_count[inner] - log_mass[tokens.bucket[inner]]
                n = np.diff(tokens.first)
                base = np.bincount(tokens.row, log_count, rows) - n * log_all
                rare = ~hot
                key_row, key_hash = tokens.row[rare], tokens.hash[rare]
                order = np.lexsort((key_hash, key_row))
                key_row, key_hash = key_row[order], key_hash[order]
                fresh = np.ones(len(key_row), bool)
                fresh[1:] = (key_row[1:] != key_row[:-1]) | (key_hash[1:] != key_hash[:-1])
                start = np.flatnonzero(fresh)
                times = np.diff(np.append(start, len(key_row))).astype(np.int32)
                offsets = pa.array(np.searchsorted(key_row[start], np.arange(rows + 1)).astype(np.int32))
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(i, rows), pa.array(n.astype(np.int64)), pa.array(np.bincount(tokens.row, hot, rows).astype(np.int64)), pa.array(base), pa.array(np.bincount(tokens.row, lp, rows))]
                    + [pa.array(np.bincount(tokens.row, rare, rows).astype(np.int64)), pa.ListArray.from_arrays(offsets, pa.array(key_hash[start].view(np.int64))), pa.ListArray.from_arrays(offsets, pa.array(times))],
                    names=["doc_id", "n_tokens", "known", "base", "score", "n_rare", "rare", "times"],
                )

    return run


def score_documents(spark: SparkSession, docs: DataFrame, keep: Column) -> DataFrame:
    """(doc_id, n_tokens, n_known, train_tokens, base_score, score) of every whole text.

    ``keep`` is the condition on doc_id of training documents.
    """
    work, texts = Scratch(spark, "maxent"), _texts(docs)
    training = texts.where(keep)
    counts = count_words(training, work)
    vocabulary = fit_vocabulary(counts)
    model = fit_maxent(training, vocabulary, work)
    partial = texts.mapInArrow(_score_batches(model, vocabulary), PARTIAL).withColumn("uid", F.monotonically_increasing_id())
    partial = work.save(partial, "partial")
    rare = partial.select("uid", F.explode(F.arrays_zip("rare", "times")).alias("w")).select("uid", F.col("w.rare").alias("h"), F.col("w.times").alias("t"))
    looked = rare.join(counts.select("h", "c"), "h", "left")
    sums = looked.groupBy("uid").agg(F.sum(F.col("t") * F.log10(F.coalesce("c", F.lit(0)) + SMOOTHING)).alias("log_rare"), F.sum(F.when(F.col("c") > 0, F.col("t")).otherwise(0)).alias("known_rare"))
    both = partial.drop("rare", "times").join(sums, "uid", "left")
    log_rare = F.coalesce("log_rare", F.lit(0.0))
    return both.select(
        "doc_id", "n_tokens", (F.col("known") + F.coalesce("known_rare", F.lit(0))).cast("long").alias("n_known"),
        F.lit(vocabulary.total).cast("long").alias("train_tokens"), (F.col("base") + log_rare).alias("base_score"), (F.col("score") + log_rare).alias("score"),
    )
