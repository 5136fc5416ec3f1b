"""Language identification by string kernels.

The kernel of two texts counts the n-grams (1 to 4 bytes, lower-cased, hashed) that both
have, divided by the root of the product of their counts. Landmark texts give a Nystroem
approximation; one-versus-rest kernel ridge regression over it gives, for each language, a
weight per landmark. Since the kernel is linear in presences, landmarks and weights fold
into one matrix and a batch of texts is scored by one product of its presence matrix.

Rules for special input: null texts and texts without a letter are ``und`` with score 0; so
is everything when no labelled text was learned; repeated rows are predicted alike; null
languages are never learned; only doc_id and text are looked at when predicting.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from snaplane.llm import textvec as tv

BITS = 15
ORDERS = (1, 2, 3, 4)
ROWS_PER_LANGUAGE = 600
LANDMARKS = 256
RIDGE = 1e-3
SLICE = 512
OVERDRAW = 1.3


def presences(raw: np.ndarray, offs: np.ndarray, i: int, j: int, bits: int = BITS) -> np.ndarray:
    """Documents by n-grams, True where a document has an n-gram."""
    lo = int(offs[i])
    data = raw[lo : int(offs[j])].astype(np.uint32)
    ends = (offs[i + 1 : j + 1] - lo).astype(np.int64)
    sizes = np.diff(offs[i : j + 1])
    base = np.repeat(np.arange(j - i, dtype=np.int64) << bits, sizes)
    stop = np.repeat(ends, sizes)
    seen = np.zeros((j - i) << bits, bool)
    place = np.arange(len(data))
    rolled = np.zeros(len(data), np.uint32)
    for order in range(1, max(ORDERS) + 1):
        rolled = rolled[: len(data) - order + 1] * np.uint32(0x01000193) + (data[order - 1 :] + np.uint32(order * 257))
        n = len(rolled)
        if n <= 0:
            break
        if order in ORDERS:
            mixed = rolled * np.uint32(0x9E3779B1)
            mixed ^= mixed >> np.uint32(15)
            slot = base[:n] + ((mixed * np.uint32(0x85EBCA77)) >> np.uint32(32 - bits))
            seen[slot[place[:n] + order <= stop[:n]]] = True
    return seen.reshape(j - i, 1 << bits)


@dataclass
class StringKernelModel:
    languages: list[str]
    folded: np.ndarray
    bits: int = BITS


def _unit(seen: np.ndarray) -> np.ndarray:
    x = seen.astype(np.float32)
    return x / np.sqrt(np.maximum(x.sum(1, keepdims=True), 1.0))


def train_kernel(seen: np.ndarray, langs: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE, bits: int = BITS) -> StringKernelModel:
    """Nystroem kernel ridge regression; landmarks are spread evenly over the languages."""
    names = sorted(set(langs))
    if not names:
        return StringKernelModel([], np.zeros((1 << bits, 0), np.float32), bits)
    codes = np.array([names.index(v) for v in langs])
    turn = np.zeros(len(codes), np.int64)
    for c in range(len(names)):
        turn[codes == c] = np.arange((codes == c).sum())
    z = _unit(seen[np.lexsort((codes, turn))[:landmarks]])
    k_mm = (z @ z.T).astype(np.float64)
    k_nm = np.concatenate([_unit(seen[a : a + 256]) @ z.T for a in range(0, len(seen), 256)]).astype(np.float64)
    goal = np.where(codes[:, None] == np.arange(len(names)), 1.0, -1.0)
    share = 1.0 / np.bincount(codes, minlength=len(names))[codes]
    weighted = k_nm * (share / share.mean())[:, None]
    system = weighted.T @ k_nm + ridge * len(codes) * k_mm + 1e-6 * np.eye(len(z))
    alpha = np.linalg.solve(system, weighted.T @ goal)
    return StringKernelModel(names, (z.T.astype(np.float64) @ alpha).astype(np.float32), bits)


def _presence_batches(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                part = batch.slice(at, SLICE)
                raw, offs = tv.text_buffers(pc.utf8_lower(part.column("text")))
                out = []
                for i, j in _small_chunks(offs):
                    out += [r.tobytes() for r in np.packbits(presences(raw, offs, i, j, bits), axis=1)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("lang"), pa.array(out, pa.binary())], names=["doc_id", "lang", "f"])

    return run


def _small_chunks(offs: np.ndarray, rows: int = 64):
    for i, j in tv.row_chunks(offs, 1 << 17):
        for at in range(i, j, rows):
            yield at, min(j, at + rows)


def fit_languages(docs: DataFrame, keep: Column, rows_per_language: int = ROWS_PER_LANGUAGE, bits: int = BITS, **options) -> StringKernelModel:
    """Learn from at most ``rows_per_language`` documents of each language, drawn by hash of the id."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    rows = rows.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & F.col("text").rlike(r"\p{L}") & keep)
    sizes = rows.groupBy("lang").agg(F.count(F.lit(1)).alias("size"))  # one row per language
    share = F.pmod(F.xxhash64("doc_id", F.lit(31)), F.lit(1 << 30)) / float(1 << 30)
    picked = rows.join(F.broadcast(sizes), "lang").where(share * F.col("size") < OVERDRAW * rows_per_language)
    found = picked.select("doc_id", "text", "lang").mapInArrow(_presence_batches(bits), "doc_id long, lang string, f binary").collect()
    found.sort(key=lambda r: (zlib.crc32(str(r["doc_id"]).encode()), r["doc_id"], r["lang"], r["f"]))
    taken: Counter = Counter()
    kept = []
    for r in found:
        taken[r["lang"]] += 1
        if taken[r["lang"]] <= rows_per_language:
            kept.append(r)
    found = kept
    seen = np.array([np.unpackbits(np.frombuffer(r["f"], np.uint8)) for r in found], bool).reshape(len(found), 1 << bits)
    return train_kernel(seen, [r["lang"] for r in found], bits=bits, **options)


_ASCII_LETTER = np.zeros(256, bool)
_ASCII_LETTER[[*range(65, 91), *range(97, 123)]] = True


def has_letter(column: pa.Array, raw: np.ndarray, offs: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(_ASCII_LETTER[raw[int(offs[0]) : int(offs[-1])]])])
    found = np.diff(total[offs - offs[0]]) > 0
    for k in np.flatnonzero(~found):
        text = column[int(k)].as_py()
        found[k] = bool(text) and any(c.isalpha() for c in text)
    return found


def predict_batches(model: StringKernelModel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                part = batch.slice(at, SLICE)
                lower = pc.utf8_lower(part.column("text"))
                raw, offs = tv.text_buffers(lower)
                best, score = np.zeros(part.num_rows, np.int64), np.zeros(part.num_rows)
                if model.languages:
                    for i, j in _small_chunks(offs):
                        seen = presences(raw, offs, i, j, model.bits)
                        f = (seen.astype(np.float32) @ model.folded) / np.sqrt(np.maximum(seen.sum(1, keepdims=True), 1))
                        e = np.exp(3.0 * (f - f.max(1, keepdims=True)))
                        best[i:j], score[i:j] = f.argmax(1), (e / e.sum(1, keepdims=True)).max(1)
                ok = has_letter(lower, raw, offs) & bool(model.languages)
                names = [model.languages[b] if o else "und" for b, o in zip(best, ok, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(names, pa.string()), pa.array(np.where(ok, score, 0.0))], names=["doc_id", "lang_pred", "score"])

    return run


def predict_languages(docs: DataFrame, model: StringKernelModel) -> DataFrame:
    """(doc_id, lang_pred, score) of every whole text."""
    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")).mapInArrow(predict_batches(model), "doc_id long, lang_pred string, score double")
