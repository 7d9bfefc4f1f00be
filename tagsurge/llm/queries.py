"""Queries that apply the corpus operators to their whole tables, and the SQL that checks them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from tagsurge import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagsurge.llm.common import materialise, shared_dir


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.language_id import fit_languages, predict_languages

    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    fold = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(4))
    model = fit_languages(docs.where(fold != 2))
    found = predict_languages(docs.select("doc_id", "text"), model, ["doc_id"])
    return found.select("doc_id", (fold == 2).alias("held_out"), "lang_pred", "score", "accepted")


def op2_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.id_store import read_index, write_store

    path = f"{shared_dir(spark)}/tagsurge/ids-{uuid.uuid4().hex}"
    write_store(table(spark, sf_dir, "documents"), path, _tokenizer_assets.path("word_bpe_49k.json"), end_id=2)
    return read_index(spark, path)


def op3_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.piece_codec import round_trip_digests

    return round_trip_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op4_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.wrapper_extract import extract_main_text

    return extract_main_text(table(spark, sf_dir, "pages"), ["page_id", "url"])


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.suffix_dedup import removal_digests

    return removal_digests(table(spark, sf_dir, "documents"))


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.near_dup import near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), words=4, percent=80)


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.decontaminate import leaked_items

    return leaked_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.toxicity import fit_toxicity, score_toxicity

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model).select("doc_id", "toxic", "severity", "p_toxic")


def op9_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.topk import top_k

    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_k(vectors, vectors.where(F.col("vec_id") % 100 == 0), k=10)


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tagsurge.llm.token_lengths import context_limits, encoded_lengths, length_histogram

    lengths = encoded_lengths(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return context_limits(materialise(length_histogram(lengths), "lengths"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_language_id": op1_language_id,
    "op2_token_store": op2_token_store,
    "op3_sentencepiece": op3_sentencepiece,
    "op4_html_extraction": op4_html_extraction,
    "op5_suffix_dedup": op5_suffix_dedup,
    "op6_near_duplicates": op6_near_duplicates,
    "op7_decontamination": op7_decontamination,
    "op8_toxicity": op8_toxicity,
    "op9_top_k": op9_top_k,
    "op10_token_counts": op10_token_counts,
}
ORACLES: dict[str, str] = {
    "op9_top_k": """
        WITH v AS (
            SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS e
            FROM embeddings
            WHERE embedding IS NOT NULL AND len(embedding) > 0
              AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
        ), s AS (
            SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2])) AS BIGINT) AS score
            FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.e) = len(c.e)
            WHERE q.vec_id % 100 = 0
        ), r AS (
            SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s
        )
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
    """,
}
