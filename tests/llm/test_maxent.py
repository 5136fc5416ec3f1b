"""The language model against a plain version of it, and its independence of how the input lies."""

import math
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from snaplane.llm import maxent
from snaplane.llm import textvec as tv
from snaplane.llm.queries import table
from snaplane.llm.training import fold
from snaplane.session import Scratch
from tests.llm.conftest import fold_of

TEXTS = ["the cat sat", "a dog ran off the mat", "", "the bird sang all day long", None, "the cat ran off", "A dog sat the cat sat"]


def all_rows(llm):
    return llm.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")


def plain_model(texts, turn, vocabulary):
    """Training position by position with dictionaries, in double precision."""
    width = maxent.WIDTH
    start = vocabulary.frequency + 1e-6
    by_class = start.reshape(maxent.CLASSES, width)
    bias = np.log(by_class.sum(1) / by_class.sum())
    inner = np.log(by_class / by_class.sum(1, keepdims=True))
    weights = {"c": {}, "p": {}}

    def words(text):
        raw, offs = tv.text_buffers(pa.array([text]))
        return vocabulary.events(maxent.tokenize(raw, offs, 0, 1))[0].tolist()

    def features(events):
        for i, e in enumerate(events):
            one, two, three = (events[i - d] if i >= d else maxent.START for d in (1, 2, 3))
            pair = int(tv.mix(np.array([one * 2048 + two], np.uint64))[0]) % maxent.PAIR_ROWS
            rows = [one, 1025 + two, 2050 + three, 3075 + pair]
            wide = [int(tv.mix(np.array([r * maxent.CLASSES + e // width], np.uint64))[0]) % maxent.WORD_ROWS for r in rows]
            yield e, rows, wide

    def chances(name, rows, base):
        logit = base + sum(weights[name].get(r, np.zeros(width)) for r in rows)
        p = np.exp(logit - logit.max())
        return p / p.sum()

    def one_update(events, rate):
        observed, expected = {"c": {}, "p": {}}, {"c": {}, "p": {}}
        for doc in events:
            for e, rows, wide in features(doc):
                for name, at, target, base in (("c", rows, e // width, bias), ("p", wide, e % width, inner[e // width])):
                    p = chances(name, at, base)
                    for r in at:
                        observed[name].setdefault(r, np.zeros(width))[target] += 1
                        expected[name][r] = expected[name].get(r, np.zeros(width)) + p
        for name in ("c", "p"):
            for r, o in observed[name].items():
                weights[name][r] = weights[name].get(r, np.zeros(width)) + rate * (o - expected[name][r]) / (o + expected[name][r] + maxent.PRIOR)

    docs = {i: words(t) for i, t in texts.items()}
    one_update(docs.values(), maxent.FIRST_STEP)
    for k in range(maxent.ROUNDS):
        one_update([d for i, d in docs.items() if turn[i] == k], maxent.STEP)

    def score(text):
        return sum(math.log10(chances("c", rows, bias)[e // width] * chances("p", wide, inner[e // width])[e % width]) for e, rows, wide in features(words(text)))

    return score


def test_model_equals_plain_version(llm):
    docs = all_rows(llm)
    turn = {r["doc_id"]: r["t"] for r in docs.select("doc_id", F.pmod(F.xxhash64("doc_id"), F.lit(maxent.ROUNDS)).alias("t")).collect()}
    learned = {i: t for i, t in enumerate(TEXTS) if i != 3}
    counts = maxent.count_words(docs.where("doc_id <> 3"), Scratch(llm, "plain"))
    vocabulary = maxent.fit_vocabulary(counts)
    score = plain_model(learned, turn, vocabulary)
    got = {r["doc_id"]: r["score"] for r in maxent.score_documents(llm, docs, F.col("doc_id") != 3).collect()}
    words = {w: n for w, n in zip(*np.unique(re.findall(r"\S+", " ".join(t.lower() for i, t in learned.items() if t)), return_counts=True), strict=True)}
    for i, text in enumerate(TEXTS):
        want = score(text)
        for w in (text or "").lower().split():  # a word that is no event has its share of its bucket
            if w not in words:
                raw, offs = tv.text_buffers(pa.array([w]))
                want += math.log10(0.1) - math.log10(vocabulary.bucket_mass[maxent.tokenize(raw, offs, 0, 1).bucket[0]])
        assert got[i] == pytest.approx(want, rel=1e-5)


def test_layout_does_not_matter(llm, small):
    docs, keep = table(llm, small, "documents"), fold(F.col("doc_id"), 10) != 0
    one, many = ({r["doc_id"]: r["score"] for r in maxent.score_documents(llm, docs.repartition(n), keep).collect()} for n in (1, 13))
    assert one.keys() == many.keys() and all(many[k] == pytest.approx(s, rel=1e-6) for k, s in one.items())


def test_every_position_is_trained(llm):
    docs = all_rows(llm)
    work = Scratch(llm, "every_position")
    vocabulary = maxent.fit_vocabulary(maxent.count_words(docs, work))
    model = maxent.fit_maxent(docs, vocabulary, work)
    raw, offs = tv.text_buffers(pa.array(TEXTS))
    events, _ = vocabulary.events(maxent.tokenize(raw, offs, 0, len(TEXTS)))
    rows = maxent.contexts(events, vocabulary.end)
    assert model.classes[rows].any(-1).all()
    assert model.places[maxent.place_rows(rows, events // maxent.WIDTH)].any(-1).all()


def test_sums_of_blocks_equal_sums_at_once(monkeypatch):
    rng = np.random.default_rng(0)
    events = rng.integers(0, maxent.EVENTS, 900)
    events[[99, 100, 500, 899]] = 7
    batch = pa.RecordBatch.from_arrays([pa.array([e.astype("<u2").tobytes() for e in np.split(events, [101, 501])], pa.binary())], names=["events"])
    whole = [np.concatenate(x) for x in zip(*maxent._event_blocks(iter([batch]), 7), strict=True)]
    monkeypatch.setattr(maxent, "GRADIENT_BLOCK", 64)
    parts = [np.concatenate(x) for x in zip(*maxent._event_blocks(iter([batch]), 7), strict=True)]
    assert (whole[0] == parts[0]).all() and (whole[1] == parts[1]).all() and (whole[1] == events).all()
    assert (whole[0][[0, 100, 101]] == maxent.contexts(np.array([3]), 7)).all()


def test_gain_on_held_out_texts(llm, oracle_dir):
    rows = maxent.score_documents(llm, table(llm, oracle_dir, "documents"), fold(F.col("doc_id"), 10) != 0).collect()
    held = [r for r in rows if fold_of(r["doc_id"], 10) == 0]
    gain = 1 - sum(r["score"] for r in held) / sum(r["base_score"] for r in held)
    print("held-out gain over smoothed unigrams", round(gain, 4))
    assert gain > 0.04


def test_one_text_holds_most_positions(llm):
    docs = llm.createDataFrame([(i, "one two three four " * (20_000 if i == 5 else 3)) for i in range(8)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in maxent.score_documents(llm, docs, F.lit(True)).collect()}
    assert got[5]["n_tokens"] == 80_001 and got[5]["score"] > got[5]["base_score"] and math.isfinite(got[0]["score"])
