"""Bradley-Terry ranking of documents by quality.

Documents labelled 1 are preferred to documents labelled 0. The logistic loss of feature
differences over such pairs gives one weight per feature; a document's strength is its
weighted feature sum. A quantile of the strengths on the training rows is the cut, and the
score is the logistic function of the distance to it, set so that the cut scores 0.3.

Features are binned surface statistics: character classes, word lengths, repetition of words
and word runs. Rules for special input: null and empty texts have all statistics 0; without
labelled rows of both kinds every document scores 1; repeated rows score alike; only doc_id
and text are looked at.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame

from snaplane.llm import textvec as tv
from snaplane.llm.training import labelled_sample

TRAIN_ROWS = 20_000
PAIRS = 100_000
THRESHOLD = 0.3
BINS = 10
SMOOTH = 48


def _class_tables() -> list[np.ndarray]:
    groups = [b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"!?", b"*#%$&@^~+=", b"|<>{}[]\\/_", b".,;:", b"'\"()-", b"\n\r", b" \t\x0b\x0c"]
    tables = []
    for group in groups:
        t = np.zeros(256, bool)
        t[list(group)] = True
        tables.append(t)
    high = np.zeros(256, bool)
    high[128:] = True
    control = np.zeros(256, bool)
    control[[*range(0, 9), *range(14, 32), 127]] = True
    return [*tables, high, control]


_CLASSES = _class_tables()
N_STATS = len(_CLASSES) + 6


def statistics(raw: np.ndarray, offs: np.ndarray, i: int, j: int) -> np.ndarray:
    """One row of shares and ratios, all from 0 to 1, per document."""
    rows = j - i
    lo = int(offs[i])
    data = raw[lo : int(offs[j])]
    bounds = offs[i : j + 1] - lo
    size = np.diff(bounds) + SMOOTH  # so that a single sign does not mark a short text
    out = np.zeros((rows, N_STATS))
    total = np.zeros(len(data) + 1, np.int64)
    for k, table in enumerate(_CLASSES):
        np.cumsum(table[data], out=total[1:])
        out[:, k] = np.diff(total[bounds]) / size
    words = tv.split_words(raw, offs, i, j)
    h = tv.word_hashes(words)
    n = words.counts
    some = np.maximum(n, 1)
    length = words.end - words.start
    k = len(_CLASSES)
    out[:, k] = np.bincount(words.row, length, rows) / some / 20.0
    out[:, k + 1] = (tv.distinct_per_row(h, words.row, rows) + 8) / (n + 8)
    for d, grams in enumerate((2, 4)):
        g, r = tv.gram_hashes(h, words.row, grams)
        out[:, k + 2 + d] = (tv.distinct_per_row(g, r, rows) + 8) / (np.bincount(r, minlength=rows) + 8)
    out[:, k + 4] = np.bincount(words.row, length > 14, rows) / (n + 8)
    out[:, k + 5] = np.bincount(words.row, length <= 1, rows) / (n + 8)
    return np.clip(out, 0.0, 1.0)


@dataclass
class BradleyTerry:
    edges: np.ndarray
    weight: np.ndarray
    cut: float
    scale: float
    trained: bool = True


def expand(stats: np.ndarray, edges: np.ndarray) -> np.ndarray:
    """Cumulative bin indicators of each statistic, next to the statistic itself."""
    bins = (stats[:, :, None] > edges[None, :, :]).reshape(len(stats), -1)
    return np.concatenate([stats, bins.astype(float)], axis=1)


def train_pairs(stats: np.ndarray, y: np.ndarray, pairs: int = PAIRS, l2: float = 1e-3, steps: int = 400, seed: int = 11) -> BradleyTerry:
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return BradleyTerry(np.zeros((N_STATS, BINS)), np.zeros(N_STATS * (BINS + 1)), 0.0, 1.0, False)
    rng = np.random.default_rng(seed)
    low, high = stats[bad], stats[good]
    shares = np.linspace(0.02, 0.98, BINS // 2)
    edges = np.concatenate([np.quantile(high, shares, axis=0), np.quantile(low, shares, axis=0)]).T
    edges = np.sort(edges, axis=1) + 1e-9
    x = expand(stats, edges)
    winners, losers = rng.choice(good, pairs), rng.choice(bad, pairs)
    weight, velocity, second = np.zeros(x.shape[1]), np.zeros(x.shape[1]), np.zeros(x.shape[1])
    for step in range(1, steps + 1):
        pick = rng.integers(0, pairs, 2048)
        d = x[winners[pick]] - x[losers[pick]]
        p = 1.0 / (1.0 + np.exp(np.clip(d @ weight, -35, 35)))
        g = -(p @ d) / len(pick) + l2 * weight
        velocity = 0.9 * velocity + 0.1 * g
        second = 0.999 * second + 0.001 * g * g
        weight -= 0.05 * (velocity / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
    strength = x @ weight
    share = len(bad) / (len(bad) + len(good))
    best, cut = -1.0, 0.0
    for q in np.clip(np.linspace(share * 0.5, share * 1.3, 81), 0, 1):
        at = float(np.quantile(strength, q))
        right = 0.5 * np.mean(strength[good] >= at) + 0.5 * np.mean(strength[bad] < at)
        right += 1e-3 * (1 - abs(q - share))
        if right > best:
            best, cut = right, at
    scale = 4.0 / max(1e-6, float(np.median(strength[good]) - cut))
    return BradleyTerry(edges, weight, cut, scale)


def _stat_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        raw, offs = tv.text_buffers(batch.column("text"))
        parts = [statistics(raw, offs, i, j) for i, j in tv.row_chunks(offs)]
        flat = np.concatenate(parts) if parts else np.zeros((0, N_STATS))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("y"), pa.array([r.tobytes() for r in flat], pa.binary())], names=["doc_id", "y", "f"])


def fit_quality(docs: DataFrame, labels: DataFrame, keep: Column, bound: int = TRAIN_ROWS, **options) -> BradleyTerry:
    """Train on at most ``bound`` labelled documents that satisfy ``keep``."""
    rows = labelled_sample(docs, labels, "quality", keep, bound).mapInArrow(_stat_batches, "doc_id long, y int, f binary").collect()
    rows.sort(key=lambda r: r["doc_id"])
    stats = np.array([np.frombuffer(r["f"]) for r in rows]).reshape(-1, N_STATS)
    return train_pairs(stats, np.array([r["y"] for r in rows]), **options)


def strength_to_score(model: BradleyTerry, stats: np.ndarray) -> np.ndarray:
    if not model.trained:
        return np.ones(len(stats))
    strength = expand(stats, model.edges) @ model.weight
    return 1.0 / (1.0 + np.exp(-np.clip(model.scale * (strength - model.cut) + np.log(THRESHOLD / (1 - THRESHOLD)), -35, 35)))


def score_batches(model: BradleyTerry):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offs = tv.text_buffers(batch.column("text"))
            score = np.zeros(batch.num_rows)
            for i, j in tv.row_chunks(offs):
                score[i:j] = strength_to_score(model, statistics(raw, offs, i, j))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(score)], names=["doc_id", "score"])

    return run


def score_quality(docs: DataFrame, model: BradleyTerry) -> DataFrame:
    """(doc_id, score) of every whole text."""
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")).mapInArrow(score_batches(model), "doc_id long, score double")


def drop_poor(docs: DataFrame, model: BradleyTerry, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, all columns, whose text scores at or above ``threshold``."""
    score = score_batches(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column("text").cast(pa.string())
            judged = next(score(iter([pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, pa.int64()), text], names=["doc_id", "text"])])))
            yield batch.filter(pc.greater_equal(judged.column("score"), threshold))

    return docs.mapInArrow(run, docs.schema)
