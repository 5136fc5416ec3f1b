"""Vectorised word handling straight on Arrow string buffers.

A word is a maximal run of bytes other than space and 0x09-0x0D, which in UTF-8 is the
same as the character class ``[^\\x20\\x09-\\x0D]+``. Word hashes are 64-bit polynomial
hashes (odd base, taken modulo 2**64) put through a finaliser.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
_BASE = U64(0x9E3779B97F4A7C15)
_BASE_INV = U64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))

SEPARATOR = np.zeros(256, bool)
SEPARATOR[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
#: For features: letters, digits and all non-ASCII bytes make words, the rest separates.
PUNCTUATED = np.ones(256, bool)
PUNCTUATED[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_POWERS: dict[str, np.ndarray] = {"up": np.ones(1, U64), "down": np.ones(1, U64)}


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of the splitmix64 generator."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def _powers(kind: str, n: int) -> np.ndarray:
    have = _POWERS[kind]
    if len(have) < n:
        size = max(n, 1 << 16)
        base = _BASE if kind == "up" else _BASE_INV
        grown = np.full(size, base, U64)
        grown[0] = 1
        have = _POWERS[kind] = np.multiply.accumulate(grown)
    return have[:n]


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string column; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = pc.fill_null(column, "")
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, offs


def row_chunks(offs: np.ndarray, limit: int = 1 << 20):
    """Ranges of rows of about ``limit`` bytes; a longer row stands alone."""
    n, i = len(offs) - 1, 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


@dataclass
class Words:
    """Words of some rows: byte bounds in ``data``, row of each word, first word of each row."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    row: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)


def split_words(raw: np.ndarray, offs: np.ndarray, i: int, j: int, lower: bool = True, separators: np.ndarray = SEPARATOR) -> Words:
    lo, hi = int(offs[i]), int(offs[j])
    data = raw[lo:hi]
    if lower:
        data = LOWER[data]
    rows = j - i
    if not len(data):
        none = np.zeros(0, np.int64)
        return Words(data, none, none, none, np.zeros(rows + 1, np.int64))
    inside = ~separators[data]
    edge = np.zeros(len(data) + 1, bool)
    bounds = (offs[i : j + 1] - lo).astype(np.int64)
    edge[bounds] = True
    opens = inside.copy()
    opens[1:] &= ~inside[:-1] | edge[1:-1]
    closes = inside
    closes[:-1] &= ~inside[1:] | edge[1:-1]
    start = np.flatnonzero(opens)
    end = np.flatnonzero(closes) + 1
    first = np.searchsorted(start, bounds)
    return Words(data, start, end, np.repeat(np.arange(rows), np.diff(first)), first)


def hash_spans(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte span, alike for equal bytes wherever they stand."""
    n = len(data)
    total = np.zeros(n + 1, U64)
    np.cumsum((data.astype(U64) + U64(1)) * _powers("up", n), out=total[1:])
    span = (total[end] - total[start]) * _powers("down", max(n, 1))[np.minimum(start, max(n - 1, 0))]
    return mix(span + (end - start).astype(U64) * U64(0xD6E8FEB86659FD93))


def word_hashes(words: Words) -> np.ndarray:
    return hash_spans(words.data, words.start, words.end)


def gram_hashes(hashes: np.ndarray, row: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes and rows of all k-word runs that stay within a row."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, U64), np.zeros(0, np.int64)
    mixed = np.zeros(n, U64)
    for d in range(k):
        mixed = mixed * U64(0x2545F4914F6CDD1D) + hashes[d : d + n]
    keep = row[:n] == row[k - 1 : k - 1 + n]
    return mix(mixed[keep] + U64(k)), row[:n][keep]


def distinct_per_row(hashes: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
    """How many distinct hashes each row has."""
    if not len(hashes):
        return np.zeros(rows, np.int64)
    order = np.lexsort((hashes, row))
    h, r = hashes[order], row[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (r[1:] != r[:-1])
    return np.bincount(r[fresh], minlength=rows)
