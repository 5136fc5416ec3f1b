"""Byte-pair encoding by an automaton built with one gadget per merge.

Start with one state that reads every byte. The gadget of merge (u, v) splits the state
reached by u: the new state keeps every arc but v, and every state that reads u gets an arc
for the merged token, leading where v led. A merge whose arc v has gone from u's state makes
no token. After all merges, exactly the right tokenisations are accepted.

A state's arcs are kept as what it lacks. Tokens are numbered along the tree in which a
token hangs below its left part, the youngest child first: when a state loses arc v, it also
never gets the arcs that later merges derive from v, and these are one run of numbers from
v's on. So a gadget writes one run into a copy of u's state, and a token's arcs are read by
one binary search in a flat table of run bounds. Tokens share states until a gadget splits
them; the merged token enters the state that v entered.

Encoding walks a pre-split word's bytes once by byte transitions, which propose the tokens
that end at a position, longest first; the arc table admits one, as every position ends
exactly one accepted path. Decoding emits the labels of arcs. The vocabulary file is read on
the driver and its bytes travel with the tasks, which compile it once per worker.

Rules for special input: null texts encode as empty texts, to no token; text equal to an
added token's content is that token, as the tokenizers library does; very long words cost
time in proportion to their length.
"""

from __future__ import annotations

import functools
import hashlib
import json
from bisect import bisect_right
from collections.abc import Iterator
from itertools import chain
from pathlib import Path

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

# Fixed pattern of the byte-level pre-tokenizer; white space as Unicode defines it.
PRE_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
CACHE_WORDS = 250_000
CACHED_WORD_CHARS = 64
REMEMBERED = 400_000


def byte_alphabet() -> dict[str, int]:
    """Printable stand-ins of the byte-level vocabulary: printable bytes stand for themselves."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table = {chr(b): b for b in plain}
    spare = (b for b in range(256) if b not in set(plain))
    return table | {chr(256 + n): b for n, b in enumerate(spare)}


class MergeAutomaton:
    """The deterministic automaton of a merge list over byte tokens.

    ``number`` gives every token its place in the derivation tree; ``bounds[first[a]:last[a]]``
    are the ends of the runs of numbers that the state reached by a does not read.
    """

    def __init__(self, labels: list[bytes], merges: list[tuple[int, int, int]]):
        """``labels[id]``: bytes of a token. ``merges``: (u, v, merged) ids in order of rank."""
        self.labels = labels
        attempts: dict[int, list[int]] = {}
        for time, (_, _, merged) in enumerate(merges):
            attempts.setdefault(merged, []).append(time)
        # A token's maker is the first of its merges that finds its arc; almost always there is but one.
        while (failed := self._compile(merges, {m: times[0] for m, times in attempts.items()}, attempts)) is not None:
            attempts[failed].pop(0)
        self.goto: dict[int, int] = {}
        self._build_reader()

    def _compile(self, merges: list[tuple[int, int, int]], makers: dict[int, int], attempts: dict[int, list[int]]) -> int | None:
        """All gadgets in order of rank; returned is a token that another of its merges has to make."""
        self.made = [len(label) == 1 for label in self.labels]
        self._number(merges, makers)
        number, below = self.number, self.stop[:]
        start: list[int] = []
        state = [start] * len(self.labels)
        for time, (u, v, merged) in enumerate(merges):
            runs = state[u]
            at = bisect_right(runs, number[v])
            if not (self.made[u] and self.made[v]) or at & 1:
                if makers[merged] == time and len(attempts[merged]) > 1:
                    return merged
                continue
            if makers[merged] != time:
                raise ValueError("two merges make one token from different states")
            target = state[v]
            low, high = number[v], below[v]
            cut_left = at > 0 and runs[at - 1] == low
            cut_right = at < len(runs) and runs[at] == high
            state[u] = runs[: at - cut_left] + [low] * (not cut_left) + [high] * (not cut_right) + runs[at + cut_right :]
            state[merged], self.made[merged] = target, True
            below[u] = number[merged]
        self._flatten(state)
        return None

    def _number(self, merges: list[tuple[int, int, int]], makers: dict[int, int]) -> None:
        """Places of tokens in the tree of left parts, and where each token's subtree stops."""
        children: list[list[int]] = [[] for _ in self.labels]
        for merged, time in sorted(makers.items(), key=lambda m: m[1]):
            children[merges[time][0]].append(merged)
        self.number, self.stop = [0] * len(self.labels), [0] * len(self.labels)
        count = 0
        for root in range(len(self.labels)):
            if root in makers:
                continue
            path = [(root, False)]
            while path:
                token, leaving = path.pop()
                if leaving:
                    self.stop[token] = count
                    continue
                self.number[token] = count
                count += 1
                path.append((token, True))
                path.extend((c, False) for c in children[token])  # the youngest is taken off first

    def _flatten(self, state: list[list[int]]) -> None:
        self.bounds: list[int] = []
        place: dict[int, int] = {}
        self.first, self.last = [], []
        for runs in state:
            at = place.get(id(runs))
            if at is None:
                at = place[id(runs)] = len(self.bounds)
                self.bounds += runs
            self.first.append(at)
            self.last.append(at + len(runs))

    def _build_reader(self) -> None:
        """Byte transitions whose state tells the longest token that ends here; shorter ones are chained."""
        goto, end, depth_order = self.goto, {}, [0]
        parent_key: list[int] = [0]
        for token, label in enumerate(self.labels):
            if not self.made[token]:
                continue
            node = 0
            for byte in label:
                key = node << 8 | byte
                step = goto.get(key)
                if step is None:
                    step = goto[key] = len(parent_key)
                    parent_key.append(key)
                node = step
            end.setdefault(node, token)
        below: list[list[int]] = [[] for _ in parent_key]
        for node in range(1, len(parent_key)):
            below[parent_key[node] >> 8].append(node)
        fail, longest = [0] * len(parent_key), [-1] * len(parent_key)
        self.length = list(map(len, self.labels))
        self.shorter = [-1] * len(self.labels)
        for node in depth_order:
            depth_order.extend(below[node])
            if not node:
                continue
            up, byte = parent_key[node] >> 8, parent_key[node] & 255
            back = fail[up]
            while up and back and (back << 8 | byte) not in goto:
                back = fail[back]
            fail[node] = goto.get(back << 8 | byte, 0) if up else 0
            token = end.get(node)
            if token is None:
                longest[node] = longest[fail[node]]
            else:
                longest[node] = token
                self.shorter[token] = longest[fail[node]]
        self.fail, self.longest, self.own = fail, longest, len(goto)

    def _step(self, state: int, byte: int) -> int:
        back = state
        while back and (back << 8 | byte) not in self.goto:
            back = self.fail[back]
        found = self.goto.get(back << 8 | byte, 0)
        if len(self.goto) < self.own + REMEMBERED:
            self.goto[state << 8 | byte] = found
        return found

    def has_arc(self, a: int, b: int) -> bool:
        """Whether the state reached by token a reads token b."""
        low = self.first[a]
        return self.made[b] and not (bisect_right(self.bounds, self.number[b], low, self.last[a]) - low) & 1

    def encode(self, word: bytes) -> list[int]:
        """The one accepted path for a word: every position has exactly one token that ends it."""
        ends = [-1] * (len(word) + 1)
        goto, longest, length, shorter = self.goto.get, self.longest, self.length, self.shorter
        bounds, number, first, last = self.bounds, self.number, self.first, self.last
        state = j = 0
        for byte in word:
            j += 1
            step = goto(state << 8 | byte)
            state = self._step(state, byte) if step is None else step
            token = longest[state]
            while token >= 0:
                i = j - length[token]
                if not i:  # the start state reads every token
                    break
                before = ends[i]
                low = first[before]
                if not (bisect_right(bounds, number[token], low, last[before]) - low) & 1:
                    break
                token = shorter[token]
            if token < 0:
                raise ValueError("a byte without a token")
            ends[j] = token
        out, at = [], len(word)
        while at:
            out.append(ends[at])
            at -= length[ends[at]]
        return out[::-1]


class WordCache(dict):
    """Ids by word. A full generation is set aside and words unused for one more are forgotten."""

    def __init__(self, automaton: MergeAutomaton):
        super().__init__()
        self.automaton, self.older = automaton, {}

    def __missing__(self, word: str) -> tuple[int, ...]:
        ids = self.older.get(word) or tuple(self.automaton.encode(word.encode()))
        if len(word) <= CACHED_WORD_CHARS:
            if len(self) >= CACHE_WORDS:
                self.older = dict(self)
                self.clear()
            self[word] = ids
        return ids


class ByteLevelTokenizer:
    def __init__(self, data: bytes):
        """``data``: the content of a byte-level tokenizer file."""
        spec = json.loads(data)
        alphabet = byte_alphabet()
        vocab = spec["model"]["vocab"]
        size = max([*vocab.values(), *(t["id"] for t in spec["added_tokens"])], default=-1) + 1
        labels = [b""] * size
        for token, i in vocab.items():
            if all(c in alphabet for c in token):
                labels[i] = bytes(alphabet[c] for c in token)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        merges = [(vocab[u], vocab[v], vocab[u + v]) for u, v in pairs]
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.automaton = MergeAutomaton(labels, merges)
        self.emit = list(labels)
        for content, i in self.added.items():
            self.emit[i] = content.encode()
        self.pre_split = regex.compile(PRE_SPLIT)
        self.split_added = regex.compile("(" + "|".join(map(regex.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.decimal = list(map(str, range(size)))
        self.words = WordCache(self.automaton)

    def encode(self, text: str) -> list[int]:
        if not self.split_added or not any(a in text for a in self.added):
            return list(chain.from_iterable(map(self.words.__getitem__, self.pre_split.findall(text))))
        out: list[int] = []
        for piece in self.split_added.split(text):
            if piece in self.added:
                out.append(self.added[piece])
            else:
                out.extend(chain.from_iterable(map(self.words.__getitem__, self.pre_split.findall(piece))))
        return out

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.emit.__getitem__, ids)).decode("utf-8", "replace")


@functools.lru_cache(maxsize=2)
def compiled(data: bytes) -> ByteLevelTokenizer:
    """One tokenizer per worker and vocabulary."""
    return ByteLevelTokenizer(data)


def load_tokenizer(path: str) -> ByteLevelTokenizer:
    return compiled(Path(path).read_bytes())


ENCODED = "doc_id long, ids array<int>"


def encode_documents(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, ids) of every whole text."""
    data = Path(path).read_bytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = compiled(data)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                ids = [tokenizer.encode(t or "") for t in part.column(1).to_pylist()]
                lengths = np.fromiter(map(len, ids), np.int32, len(ids))
                flat = np.concatenate([np.asarray(i, np.int32) for i in ids]) if ids else np.zeros(0, np.int32)
                offsets = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))], names=["doc_id", "ids"])

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")).mapInArrow(run, ENCODED)


def decode_documents(encoded: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) back from (doc_id, ids)."""
    data = Path(path).read_bytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = compiled(data)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([tokenizer.decode(i or []) for i in batch.column(1).to_pylist()], pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


DIGEST = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_digests(docs: DataFrame, path: str, with_ids: bool = False) -> DataFrame:
    """Encode, decode and digest in one pass over the texts; ``with_ids`` adds the ids themselves."""
    data = Path(path).read_bytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = compiled(data)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                counts, digests, decoded, every = [], [], [], []
                for text in part.column(1).to_pylist():
                    ids = tokenizer.encode(text or "")
                    counts.append(len(ids))
                    digests.append(hashlib.sha256(",".join(map(tokenizer.decimal.__getitem__, ids)).encode()).hexdigest())
                    decoded.append(hashlib.sha256(tokenizer.decode(ids).encode()).hexdigest())
                    if with_ids:
                        every.append(np.asarray(ids, np.int32))
                columns = {"doc_id": part.column(0), "n_tokens": pa.array(counts, pa.int64()), "ids_sha256": pa.array(digests, pa.string()), "decoded_sha256": pa.array(decoded, pa.string())}
                if with_ids:
                    offsets = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
                    columns["ids"] = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(every)))
                yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"].cast("string").alias("text")).mapInArrow(run, DIGEST + (", ids array<int>" if with_ids else ""))
