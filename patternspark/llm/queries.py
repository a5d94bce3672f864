"""Entry points of the operators: the queries that ``__spark_entry__`` adds, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from patternspark.llm import ann, bpe, licences, mixing, quality, simhash, simple8b, toxicity, vectors, warc
from patternspark.llm.common import table


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from patternspark import _tokenizer_assets as vocab

    return simple8b.token_files(table(spark, sf_dir, "documents"), vocab.path("byte_bpe_50k.json"))


def op2_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(table(spark, sf_dir, "documents"))


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_copies(table(spark, sf_dir, "documents"))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.verdicts(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from patternspark import _tokenizer_assets as vocab

    return bpe.fingerprints(table(spark, sf_dir, "documents"), vocab.path("byte_bpe_multi_50k.tiktoken"), vocab.PATTERN)


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.derivatives(table(spark, sf_dir, "pages"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.report(table(spark, sf_dir, "documents"))


def op8_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.resample(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_vector_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_copies(table(spark, sf_dir, "embeddings"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_token_files, op2_licences, op3_simhash, op4_toxicity, op5_byte_bpe, op6_warc, op7_mixing, op8_nearest, op9_quality, op10_vector_copies)
}

#: Only integers and booleans are compared, so sums in another order cannot matter.
ORACLE_SQL: dict[str, str] = {
    "op10_vector_copies": """
        WITH RECURSIVE v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL),
        l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
        r AS (SELECT vec_id, vec_id AS reached FROM embeddings UNION SELECT r.vec_id, l.b FROM r JOIN l ON l.a = r.reached),
        c AS (SELECT vec_id, min(reached) AS component_id FROM r GROUP BY vec_id),
        n AS (SELECT a, count(*) AS n FROM l GROUP BY a)
        SELECT c.vec_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_links, c.component_id, c.vec_id = c.component_id AS kept FROM c LEFT JOIN n ON n.a = c.vec_id
    """,
}
