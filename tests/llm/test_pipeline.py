"""The pipeline's stages, each against its operator's decision on its own input."""

import collections

import pytest
from pyspark.sql import functions as F

from snaplane.llm import ngram_join, queries
from snaplane.llm.quality import fit_quality, score_quality
from snaplane.llm.toxicity import fit_toxicity, score_toxicity
from snaplane.llm.training import fold
from tests.llm.conftest import DOCS, ODD

pipeline = pytest.importorskip("corpus_pipeline")


def test_stages_in_order(llm, oracle_dir):
    assert [n for n, _ in pipeline.STAGES] == ["toxicity", "quality", "near_copies", "mixing", "encoding"]
    docs = queries.table(llm, oracle_dir, "documents")
    labels = queries.table(llm, oracle_dir, "labels")
    columns = docs.columns
    stages = dict(pipeline.STAGES)

    kept = stages["toxicity"](llm, docs, oracle_dir).cache()
    model = fit_toxicity(docs, labels, fold(F.col("doc_id"), 4) != 2)
    want = {r["doc_id"] for r in score_toxicity(docs, model).collect() if r["score"] < 0.3}
    assert {r["doc_id"] for r in kept.collect()} == want and kept.columns == columns

    good = stages["quality"](llm, kept, oracle_dir).cache()
    model = fit_quality(docs, labels, fold(F.col("doc_id"), 5) != 0)
    want = {r["doc_id"] for r in score_quality(kept, model).collect() if r["score"] >= 0.3}
    assert {r["doc_id"] for r in good.collect()} == want and good.columns == columns

    single = stages["near_copies"](llm, good, oracle_dir).cache()
    groups = collections.defaultdict(set)
    for r in ngram_join.ngram_components(llm, good, 5, 80, 100).collect():
        groups[r["component_id"]].add(r["doc_id"])
    assert sorted(r["doc_id"] for r in single.collect()) == sorted(min(g) for g in groups.values())

    mixed = stages["mixing"](llm, single, oracle_dir).cache()
    copies = collections.Counter(r["doc_id"] for r in mixed.collect())
    assert set(copies) <= {r["doc_id"] for r in single.collect()} and max(copies.values()) <= 3 and mixed.columns == columns

    tokens = stages["encoding"](llm, mixed, oracle_dir)
    assert collections.Counter(r["doc_id"] for r in tokens.collect()) == copies
    assert all(r["n_tokens"] == len(r["ids"]) for r in tokens.take(50))


def test_odd_rows_pass_through(llm, small):
    docs = llm.createDataFrame([*ODD, (None, "a row without an id that stays", "en", "a", 30)], DOCS)
    for name, stage in pipeline.STAGES:
        docs = stage(llm, docs, small)
        assert docs.count() > 0, name


def test_empty_table(llm, small, nothing):
    docs = nothing
    for _, stage in pipeline.STAGES:
        docs = stage(llm, docs, small)
        assert docs.count() == 0
