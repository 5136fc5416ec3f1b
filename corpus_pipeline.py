"""Five stages from raw documents to tokens: toxicity, quality, near copies, source mix, encoding.

Every stage takes (spark, docs, sf_dir), works on all rows its predecessor kept, and returns
the columns of documents; the last one returns token ids and digests.

Null and empty texts are scored like any text, are nobody's near copy, count no words in the
mix (they go where their block goes) and encode to no token. Rows of one id with different texts are
documents of their own until the mix, where rows of one id share its placements; repeated
rows leave one as near copies. Rows without an id stay through all stages. Empty tables stay
empty; extra columns are carried along.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snaplane.llm.bpe import encode_digests
from snaplane.llm.mixing import expand_mix, mix_sources
from snaplane.llm.ngram_join import one_of_each_group
from snaplane.llm.quality import drop_poor, fit_quality
from snaplane.llm.queries import SHARDS, prepare, table, vocabulary
from snaplane.llm.toxicity import drop_toxic, fit_toxicity
from snaplane.llm.training import fold
from snaplane.session import Scratch


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model scores 0.3 or more go."""
    prepare(spark)
    model = fit_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), fold(F.col("doc_id"), 4) != 2)
    return drop_toxic(docs, model)


def reject_poor(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ranking scores under 0.3 go."""
    prepare(spark)
    model = fit_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), fold(F.col("doc_id"), 5) != 0)
    return drop_poor(docs, model)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word Jaccard similarity of 0.8 or more stays."""
    prepare(spark)
    return one_of_each_group(spark, docs, 5, 80, 100)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the source mix takes them."""
    prepare(spark)
    return expand_mix(docs, mix_sources(spark, docs, SHARDS))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text with digests of ids and decoded text."""
    prepare(spark)
    return encode_digests(docs, vocabulary(), with_ids=True)


STAGES = [("toxicity", reject_toxic), ("quality", reject_poor), ("near_copies", drop_near_copies), ("mixing", mix), ("encoding", encode)]

#: Trained models, hashed draws and byte-pair merges have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what lies between stages is written to the shared folder."""
    work = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for n, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if n < len(STAGES) - 1:
            docs = work.save(docs, name)
            if n:
                work.free(STAGES[n - 1][0])
    return docs
