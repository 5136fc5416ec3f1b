"""Numpy and byte-level parts against plain versions; no Spark."""

import random
import re

import numpy as np
import pyarrow as pa
import pytest

from snaplane.llm import bpe, hnsw, langid, maxent, media, ngram_join, quality, sharding, toxicity
from snaplane.llm import textvec as tv
from snaplane.llm.queries import vocabulary

TEXTS = ["", " a  B\tc\n", "Ünï wörd ünï", "x" * 3000 + " y", "one", "tail ", "\x0b\x0cq"]


def test_words_and_hashes_match_the_pattern():
    raw, offs = tv.text_buffers(pa.array([*TEXTS, None]))
    words = tv.split_words(raw, offs, 0, len(TEXTS) + 1)
    h = tv.word_hashes(words)
    found = [bytes(words.data[a:b]).decode() for a, b in zip(words.start, words.end, strict=True)]
    want = [w for t in TEXTS for w in re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))]
    assert found == want
    by_word = {}
    for w, x in zip(found, h.tolist(), strict=True):
        assert by_word.setdefault(w, x) == x
    assert len(set(by_word.values())) == len(by_word)
    sliced = pa.array(TEXTS).slice(1, 3)
    raw, offs = tv.text_buffers(sliced)
    assert [bytes(raw[offs[i] : offs[i + 1]]).decode() for i in range(3)] == TEXTS[1:4]


def test_row_chunks_cover_all_rows():
    offs = np.cumsum([0, 5, 0, 100, 3, 3, 0])
    assert [r for i, j in tv.row_chunks(offs, 10) for r in range(i, j)] == list(range(6))


def test_distinct_counts():
    assert tv.distinct_per_row(np.array([5, 5, 7, 5], np.uint64), np.array([0, 0, 0, 2]), 3).tolist() == [2, 0, 1]


@pytest.mark.parametrize("size", [0, 1, 143, 162, 163, 575, 576, 577, 9216, 9217, 60_000])
def test_stream_round_trip(size):
    payload = media.pad_payload(bytes(random.Random(size).randrange(256) for _ in range(size)))
    assert len(payload) % 576 == 0 and len(payload) > 0
    stream = media.mux(payload)
    report = media.demux(stream)
    assert len(stream) % 188 == 0 and all(stream[i] == 0x47 for i in range(0, len(stream), 188))
    assert b"".join(u.data for u in report.units) == payload
    assert report.programs == {1: 0x1000} and report.streams == {0x100: 6}
    assert (report.continuity_errors, report.packet_errors, report.table_errors, report.sync_errors) == (0, 0, 0, 0)
    assert [u.pts for u in report.units] == [i * 3600 for i in range(len(report.units))]
    assert [k for k, _ in media.access_points(report)] == list(range(0, len(report.units), 8))


def test_damaged_streams():
    stream = media.mux(media.pad_payload(b"z" * 40_000))
    lost = stream[: 188 * 10] + stream[188 * 11 :]
    report = media.demux(lost)
    assert report.continuity_errors == 1 and len(report.units) == len(media.demux(stream).units) - 1
    twice = stream[: 188 * 11] + stream[188 * 10 :]
    assert media.demux(twice).duplicates == 1 and media.demux(twice).continuity_errors == 0
    assert media.demux(b"junk" + stream).sync_errors == 1
    bad = bytearray(stream)
    bad[12] ^= 1
    assert media.demux(bytes(bad)).table_errors == 1
    assert media.demux(b"").packets == 0 and media.demux(b"\x00" * 400).units == []
    assert media.unpack_timestamp(media.pack_timestamp((1 << 33) - 1)) == (1 << 33) - 1
    assert media.section_crc(b"123456789") == 0x0376E6E7


@pytest.fixture(scope="module")
def tokenizer():
    return bpe.load_tokenizer(vocabulary())


def test_tokens_equal_the_library(tokenizer):
    from tokenizers import Tokenizer

    ref, rng = Tokenizer.from_file(vocabulary()), random.Random(3)
    letters = "aaabbbeinrst  '\n\t\x1c\x85é日12_-!À😀"
    texts = ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(1500)]
    texts += ["a" * n for n in range(50)] + [" " * n for n in range(30)] + ["<|endoftext|>x<|endoftext|>", "they're WE'LL", "=" * 90, "ab" * 50, "y" * 4000]
    for t in texts:
        ids = ref.encode(t, add_special_tokens=False).ids
        assert tokenizer.encode(t) == ids
        assert tokenizer.decode(ids) == ref.decode(ids, skip_special_tokens=False)


def test_automaton_accepts_only_merged_pairs():
    labels = [b"a", b"b", b"ab", b"aa", b"aab"]
    auto = bpe.MergeAutomaton(labels, [(0, 1, 2), (0, 0, 3), (0, 2, 4)])
    assert not auto.has_arc(0, 1) and not auto.has_arc(0, 0) and auto.has_arc(2, 0) and not auto.has_arc(0, 2)
    for word in (b"a", b"ab", b"aab", b"aaab", b"abab", b"aaaa", b"baab"):
        tokens = [bytes([c]) for c in word]
        for u, v in ((b"a", b"b"), (b"a", b"a"), (b"a", b"ab")):
            i = 0
            while i < len(tokens) - 1:
                if tokens[i] == u and tokens[i + 1] == v:
                    tokens[i : i + 2] = [u + v]
                i += 1
        assert [labels[t] for t in auto.encode(word)] == tokens


def merged_by_rank(word, merges, labels):
    """Byte-pair encoding as defined: the pair of lowest rank first, from the left."""
    tokens = [labels.index(bytes([c])) for c in word]
    rank = {}
    for n, (u, v, m) in enumerate(merges):
        rank.setdefault((u, v), (n, m))
    while True:
        found = min((rank[p][0] for p in zip(tokens, tokens[1:], strict=False) if p in rank), default=None)
        if found is None:
            return tokens
        u, v, m = merges[found]
        i, out = 0, []
        while i < len(tokens):
            if tokens[i : i + 2] == [u, v]:
                out.append(m)
                i += 2
            else:
                out.append(tokens[i])
                i += 1
        tokens = out


def tokenisations(word, labels, made):
    if not word:
        yield []
    for t, label in enumerate(labels):
        if made[t] and word.startswith(label):
            for rest in tokenisations(word[len(label) :], labels, made):
                yield [t, *rest]


def test_tables_accept_exactly_the_merged_paths():
    rng = random.Random(5)
    for _ in range(60):
        labels, merges = [b"a", b"b", b"c"], []
        for _ in range(rng.randrange(1, 9)):
            u, v = rng.randrange(len(labels)), rng.randrange(len(labels))
            label = labels[u] + labels[v]
            if len(label) <= 5 and not any(m[:2] == (u, v) for m in merges):
                if label not in labels:
                    labels.append(label)
                merges.append((u, v, labels.index(label)))
        auto = bpe.MergeAutomaton(labels, merges)
        for word in {bytes(rng.choice(b"abc") for _ in range(rng.randrange(1, 8))) for _ in range(60)}:
            want = merged_by_rank(word, merges, labels)
            accepted = [t for t in tokenisations(word, labels, auto.made) if all(auto.has_arc(a, b) for a, b in zip(t, t[1:], strict=False))]
            assert accepted == [want] and auto.encode(word) == want


def test_a_merge_without_its_arc_makes_nothing():
    auto = bpe.MergeAutomaton([b"a", b"b", b"c", b"ab", b"bc", b"abc"], [(0, 1, 3), (1, 2, 4), (0, 4, 5)])
    assert not auto.made[5] and auto.encode(b"abc") == [3, 2] and auto.encode(b"bc") == [4]


def test_graph_recall_and_storage():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(2000, 24)) * rng.uniform(0.5, 2, size=(2000, 1))
    g = hnsw.Graph.build(x)
    again = hnsw.Graph.from_bytes(*g.to_bytes()[:2], g.to_bytes()[2], 24)
    ids, scores = again.search(x[::20])
    best = np.argsort(-(x[::20] @ x.T), axis=1)[:, :20]
    assert np.mean([len(set(a) & set(b[:20])) / 20 for a, b in zip(best.tolist(), ids.tolist(), strict=True)]) >= 0.9
    assert np.allclose(scores[:, 0], (x[::20] * x[ids[:, 0]]).sum(1))
    one = hnsw.Graph.build(x[:1])
    assert one.search(x[:3])[0].tolist() == [[0], [0], [0]]


def plain_differencing(sizes, width):
    """Sums only: the two tuples of largest spread are added, one of them reversed."""
    held = [sorted([s, *[0] * (width - 1)], reverse=True) for s in sizes]
    while len(held) > 1:
        held.sort(key=lambda t: t[-1] - t[0])
        joined = [x + y for x, y in zip(held[0], reversed(held[1]), strict=True)]
        held = [*held[2:], sorted(joined, reverse=True)]
    return held[0]


def test_differencing_is_tight_and_equals_the_plain_form():
    rng = random.Random(1)
    items = [rng.randrange(1, 10_000) for _ in range(400)]
    parts = sharding.difference(items, 4)
    sums = np.bincount(parts, items, 4)
    assert sums.max() - sums.min() <= 5
    four = sharding.difference([8, 7, 6, 5, 4], 2)
    assert sorted(np.bincount(four, [8, 7, 6, 5, 4], 2)) == [14, 16]
    assert len(sharding.difference([], 3)) == 0 and sharding.difference([5], 3).tolist() == [0] and sharding.difference([5, 5], 1).tolist() == [0, 0]
    for _ in range(20):
        some = rng.sample(range(1, 100_000), 30)  # distinct sizes and spreads: no ties to break
        parts = sharding.difference(some, 5)
        assert sorted(np.bincount(parts, some, 5), reverse=True) == plain_differencing(some, 5)


def test_packed_integers():
    for values in ([0], [3, 3, 4], [0, 1 << 39], sorted(random.Random(2).randrange(1 << 40) for _ in range(500))):
        x = np.array(values, np.uint64)
        assert ngram_join.unpack_ascending(ngram_join.pack_ascending(x)).tolist() == values


def test_prefix_length_never_loses_a_link():
    for num, den in ((90, 100), (80, 100)):
        t = ngram_join.Threshold(num, den)
        n = np.arange(1, 400)
        need = -(-num * n // den)
        assert (t.prefix(n) == n - need + 1).all()


def test_pairs_learn_an_order():
    rng = np.random.default_rng(0)
    stats = rng.random((600, quality.N_STATS))
    y = (stats[:, 3] < 0.7).astype(int)
    model = quality.train_pairs(stats, y)
    score = quality.strength_to_score(model, stats)
    assert ((score >= 0.3) == (y == 1)).mean() > 0.97
    assert quality.strength_to_score(quality.train_pairs(stats, np.ones(600)), stats).tolist() == [1.0] * 600


def test_ftrl_finds_few_weights():
    rng = np.random.default_rng(0)
    rows, y = [], []
    for _ in range(1500):
        toxic = rng.random() < 0.2
        rows.append(np.unique(np.append(rng.integers(0, 4000, 80), [4100] if toxic else [])).astype(np.int64))
        y.append(float(toxic))
    model = toxicity.train_ftrl(rows, np.array(y), bits=13)
    assert 4100 in model.index.tolist() and len(model.index) < 800
    assert toxicity.train_ftrl([], np.zeros(0)).trained is False


def test_string_kernel_equals_its_definition():
    texts = ["the cat sat", "le chat est", "der hund ist", "the dog ran", "le chien va", "die katze ist"]
    langs = ["en", "fr", "de", "en", "fr", "de"]
    raw, offs = tv.text_buffers(pa.array(texts))
    seen = langid.presences(raw, offs, 0, 6, 12)
    for k, t in enumerate(texts):
        b = t.encode()
        assert seen[k].sum() <= len({b[i : i + n] for n in (1, 2, 3, 4) for i in range(len(b) - n + 1)})
        alone = tv.text_buffers(pa.array([t]))
        assert (langid.presences(*alone, 0, 1, 12)[0] == seen[k]).all()
    model = langid.train_kernel(seen, langs, bits=12)
    f = langid._unit(seen) @ model.folded
    assert [model.languages[i] for i in f.argmax(1)] == langs


def test_class_factored_softmax_is_a_distribution():
    rng = np.random.default_rng(0)
    model = maxent.MaxEnt.from_frequencies(rng.random(maxent.EVENTS) + 0.1)
    model.classes += rng.normal(size=model.classes.shape).astype(np.float32) * 0.1
    model.places += rng.normal(size=model.places.shape).astype(np.float32) * 0.1
    rows = np.repeat(np.array([[5, 1030, 2060, 3080]]), maxent.EVENTS, axis=0)
    assert np.exp(maxent.log_probability(model, np.arange(maxent.EVENTS), rows)).sum() == pytest.approx(1.0, abs=1e-4)


def test_updates_raise_likelihood():
    rng = np.random.default_rng(0)
    raw, offs = tv.text_buffers(pa.array([" ".join(rng.choice(["ab cd", "ef gh", "ij kl"], 400)) for _ in range(6)]))
    tokens = maxent.tokenize(raw, offs, 0, 6)
    h, at, n = np.unique(tokens.hash, return_index=True, return_counts=True)
    hot = list(zip(h.view(np.int64).tolist(), tokens.bucket[at].tolist(), n.tolist(), strict=True))
    sums = {}
    for _, b, c in hot:
        sums[b] = (sums.get(b, (0, 0))[0] + 1, sums.get(b, (0, 0))[1] + c)
    vocabulary_ = maxent.build_vocabulary(hot, sums, int(n.sum()), len(h))
    events, own = vocabulary_.events(tokens)
    assert own.all()
    rows = maxent.contexts(events, vocabulary_.end)
    model = maxent.MaxEnt.from_frequencies(vocabulary_.frequency)
    likelihood = [maxent.log_probability(model, events, rows).sum()]
    for turn in range(5):
        tables = maxent.CountTables()
        (tables.add_first if not turn else tables.add)(model, rows, events)
        if not turn:
            tables.settle_first(model)
        for name, weights in (("c", model.classes), ("p", model.places)):
            weights += maxent.step(tables.observed[name].reshape(-1, maxent.WIDTH), tables.expected[name].T, maxent.STEP).astype(np.float32)
        likelihood.append(maxent.log_probability(model, events, rows).sum())
    assert likelihood == sorted(likelihood) and likelihood[-1] > likelihood[0] * 0.7
