"""FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features are presences of single words, their stems (first 4 to 7 bytes), pairs, and pairs
with one word between, of words made of letters, digits and non-ASCII bytes, ASCII-lower-cased. Rates are per coordinate and
L1 keeps few weights, so the model is a short pair of arrays.

Rules for special input: null and empty texts have no feature and get the score of the bias
alone; without a labelled row every score is 0; repeated rows are scored alike; only doc_id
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

BITS = 20
TRAIN_ROWS = 4000
THRESHOLD = 0.3
STEMS = (4, 5, 6, 7)


def hashed_features(raw: np.ndarray, offs: np.ndarray, i: int, j: int, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    """Rows and feature numbers (with repeats) of documents i to j."""
    words = tv.split_words(raw, offs, i, j, separators=tv.PUNCTUATED)
    h = tv.word_hashes(words)
    row = words.row
    found = [(h, row), tv.gram_hashes(h, row, 2)]
    if len(h) > 2:
        same = row[:-2] == row[2:]
        found.append((tv.mix(h[:-2][same] * np.uint64(0x9FB21C651E98DF25) + h[2:][same]), row[:-2][same]))
    length = words.end - words.start
    for cut in STEMS:
        long = length > cut
        stem = tv.hash_spans(words.data, words.start[long], words.start[long] + cut)
        found.append((tv.mix(stem + np.uint64(cut)), row[long]))
    shift = np.uint64(64 - bits)
    return np.concatenate([r for _, r in found]), np.concatenate([(x >> shift).astype(np.int64) for x, _ in found])


@dataclass
class FtrlModel:
    """Non-zero weights by feature number, and the bias."""

    index: np.ndarray
    weight: np.ndarray
    bias: float
    bits: int = BITS
    trained: bool = True


def train_ftrl(features: list[np.ndarray], labels: np.ndarray, bits: int = BITS, alpha: float = 1.0, beta: float = 1.0, l1: float = 8.0, l2: float = 0.5, epochs: int = 5, batch: int = 32, seed: int = 3) -> FtrlModel:
    """Follow the regularised leader; one extra coordinate without penalty is the bias."""
    size = 1 << bits
    z, n = np.zeros(size + 1), np.zeros(size + 1)
    if not len(labels):
        return FtrlModel(np.zeros(0, np.int64), np.zeros(0, np.float32), 0.0, bits, False)

    def weights(k: np.ndarray) -> np.ndarray:
        zk = z[k]
        penalty = np.where(k == size, 0.0, l1)
        return np.where(np.abs(zk) <= penalty, 0.0, -(zk - np.sign(zk) * penalty) / ((beta + np.sqrt(n[k])) / alpha + l2))

    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        order = rng.permutation(len(labels))
        for at in range(0, len(order), batch):
            picked = order[at : at + batch]
            index = np.concatenate([np.append(features[d], size) for d in picked])
            row = np.repeat(np.arange(len(picked)), [len(features[d]) + 1 for d in picked])
            keys, inverse = np.unique(index, return_inverse=True)
            w = weights(keys)
            margin = np.bincount(row, w[inverse], len(picked))
            error = 1.0 / (1.0 + np.exp(-np.clip(margin, -35, 35))) - labels[picked]
            g = np.bincount(inverse, error[row], len(keys))
            g2 = np.bincount(inverse, error[row] ** 2, len(keys))
            sigma = (np.sqrt(n[keys] + g2) - np.sqrt(n[keys])) / alpha
            z[keys] += g - sigma * w
            n[keys] += g2
    every = np.flatnonzero(n[:size])
    w = weights(every)
    return FtrlModel(every[w != 0], w[w != 0].astype(np.float32), float(weights(np.array([size]))[0]), bits)


def _feature_batches(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offs = tv.text_buffers(batch.column("text"))
            out = []
            for i, j in tv.row_chunks(offs):
                row, index = hashed_features(raw, offs, i, j, bits)
                cut = np.searchsorted(np.sort(row), np.arange(j - i + 1))
                index = index[np.argsort(row, kind="stable")]
                out += [np.unique(index[cut[k] : cut[k + 1]]).astype(np.int32).tobytes() for k in range(j - i)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("y"), pa.array(out, pa.binary())], names=["doc_id", "y", "f"])

    return run


def fit_toxicity(docs: DataFrame, labels: DataFrame, keep: Column, bits: int = BITS, bound: int = TRAIN_ROWS, **options) -> FtrlModel:
    """Train on at most ``bound`` labelled documents that satisfy ``keep``."""
    rows = labelled_sample(docs, labels, "toxic", keep, bound).mapInArrow(_feature_batches(bits), "doc_id long, y int, f binary").collect()
    rows.sort(key=lambda r: r["doc_id"])
    return train_ftrl([np.frombuffer(r["f"], np.int32) for r in rows], np.array([r["y"] for r in rows], float), bits, **options)


def score_batches(model: FtrlModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dense = np.zeros(1 << model.bits, np.float32)
        dense[model.index] = model.weight
        for batch in batches:
            raw, offs = tv.text_buffers(batch.column("text"))
            score = np.zeros(batch.num_rows)
            for i, j in tv.row_chunks(offs):
                row, index = hashed_features(raw, offs, i, j, model.bits)
                live = dense[index] != 0
                key = np.unique(row[live] << model.bits | index[live])
                margin = np.bincount(key >> model.bits, dense[key & ((1 << model.bits) - 1)], j - i) + model.bias
                score[i:j] = 1.0 / (1.0 + np.exp(-np.clip(margin, -35, 35)))
            if not model.trained:
                score[:] = 0.0
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(score)], names=["doc_id", "score"])

    return run


def score_toxicity(docs: DataFrame, model: FtrlModel) -> DataFrame:
    """(doc_id, score) of every whole text."""
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")).mapInArrow(score_batches(model), "doc_id long, score double")


def drop_toxic(docs: DataFrame, model: FtrlModel, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs``, all columns, whose text scores below ``threshold``."""
    score = score_batches(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column("text").cast(pa.string())
            judged = next(score(iter([pa.RecordBatch.from_arrays([pa.nulls(batch.num_rows, pa.int64()), text], names=["doc_id", "text"])])))
            yield batch.filter(pc.less(judged.column("score"), threshold))

    return docs.mapInArrow(run, docs.schema)
