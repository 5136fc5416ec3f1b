"""Contract queries of the ten operators, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snaplane.llm.training import fold
from snaplane.session import ship_package

SHARDS = 8


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


BATCH_ROWS = 1000
BATCH_BYTES = 4 << 20


def prepare(spark: SparkSession) -> None:
    """Ship the package, and keep Arrow batches small where the session has the defaults, since texts can be long."""
    ship_package(spark)
    rows, size = "spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(spark.conf.get(rows)) > BATCH_ROWS:
        spark.conf.set(rows, str(BATCH_ROWS))
    spark.conf.set(size, str(BATCH_BYTES))


def _prepared(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        prepare(spark)
        return query(spark, sf_dir)

    run.__name__, run.__doc__ = query.__name__, query.__doc__
    return run


def vocabulary() -> str:
    from snaplane import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Texts as MPEG transport streams, read back and digested."""
    from snaplane.llm.media import media_features, store_media

    return media_features(store_media(table(spark, sf_dir, "documents")))


def op2_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of documents linked by Jaccard similarity of word 3-grams of 0.9 or more."""
    from snaplane.llm.ngram_join import ngram_components

    return ngram_components(spark, table(spark, sf_dir, "documents"), 3, 90, 100)


def _judged(scored: DataFrame, folds: int, held: int, threshold: float) -> DataFrame:
    held_out = fold(F.col("doc_id"), folds) == held
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality of every document by pairwise ranking."""
    from snaplane.llm.quality import THRESHOLD, fit_quality, score_quality

    docs = table(spark, sf_dir, "documents")
    model = fit_quality(docs, table(spark, sf_dir, "labels"), fold(F.col("doc_id"), 5) != 0)
    return _judged(score_quality(docs, model), 5, 0, THRESHOLD)


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token ids of whole texts by the merge automaton, and the texts decoded from them."""
    from snaplane.llm.bpe import encode_digests

    return encode_digests(table(spark, sf_dir, "documents"), vocabulary())


def op5_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest vectors of every twentieth, by graphs per shard."""
    from snaplane.llm.hnsw import nearest

    return nearest(spark, table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, 20)


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every document by FTRL-proximal logistic regression."""
    from snaplane.llm.toxicity import THRESHOLD, fit_toxicity, score_toxicity

    docs = table(spark, sf_dir, "documents")
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"), fold(F.col("doc_id"), 4) != 2)
    return _judged(score_toxicity(docs, model), 4, 2, THRESHOLD)


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document by string kernels."""
    from snaplane.llm.langid import fit_languages, predict_languages

    docs = table(spark, sf_dir, "documents")
    model = fit_languages(docs, fold(F.col("doc_id"), 5) != 0)
    found = predict_languages(docs, model)
    return found.select("doc_id", (fold(F.col("doc_id"), 5) == 0).alias("held_out"), "lang_pred", "score")


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Karmarkar-Karp shards of near equal bytes; equal texts stay together."""
    from snaplane.llm.sharding import shard_documents

    placed = shard_documents(spark, table(spark, sf_dir, "documents"), SHARDS)
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words each document gives to a mix whose sources meet their target shares."""
    from snaplane.llm.mixing import mix_sources

    mixed = mix_sources(spark, table(spark, sf_dir, "documents"), SHARDS)
    return mixed.select("doc_id", "size", "source_size", "target", "taken", "copies", F.transform("placements", lambda p: p["shard"]).alias("shards"))


def op10_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log probability of every text under the maximum-entropy model, beside smoothed unigrams."""
    from snaplane.llm.maxent import score_documents

    scored = score_documents(spark, table(spark, sf_dir, "documents"), fold(F.col("doc_id"), 10) != 0)
    return scored.withColumn("held_out", fold(F.col("doc_id"), 10) == 0)


_ALL = (op1_media, op2_ngram_join, op3_quality, op4_bpe, op5_neighbours, op6_toxicity, op7_language, op8_sharding, op9_mixing, op10_lm_scoring)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {q.__name__: _prepared(q) for q in _ALL}


_OP2_SQL = r"""WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sh AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 3 THEN list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM d),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY 1),
both_in AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS (SELECT x, y FROM both_in JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * c >= 90 * (p.n + q.n - c)),
sym AS (SELECT x, y FROM links UNION SELECT y, x FROM links),
reach(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, s.y FROM reach r JOIN sym s ON s.x = r.b)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, (SELECT min(b) FROM reach WHERE a = d.doc_id) AS component_id FROM documents d LEFT JOIN n USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    """SQL for the one query that SQL expresses; models, hashed draws, automata and approximate search have none."""
    return {"op2_ngram_join": _OP2_SQL}
