"""A corpus pipeline: five stages over the documents table, each on all that its predecessor kept.

STAGES names the stages in order; a stage takes (spark, docs, sf_dir) and returns a DataFrame. All
but the last return the columns of ``documents``. ``run`` writes each stage's rows as Parquet into
the shared folder and reads them again as the next one's documents.

Null texts pass every filter; empty tables give empty tables; columns that a stage does not know
pass through unchanged.
"""

from __future__ import annotations

from tagsurge import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagsurge.llm.common import materialise
from tagsurge.llm.decontaminate import without_leaks
from tagsurge.llm.near_dup import one_of_each
from tagsurge.llm.piece_codec import round_trip
from tagsurge.llm.suffix_dedup import without_repeats
from tagsurge.llm.toxicity import fit_toxicity, without_toxic

#: Every stage has operators that SQL cannot express; tests hold the stages against brute force.
ORACLE_SQL = None


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose expected severity stays below the fitted bound."""
    model = fit_toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return without_toxic(docs, model)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more."""
    return one_of_each(docs, words=5, percent=80)


def suffix_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without what lies in a 200-byte string that starts elsewhere too; n_chars follows the text."""
    cut = without_repeats(docs, length=200)
    return cut.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else cut


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item within a fifth of its words in edits."""
    return without_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def sentencepiece(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, their number, and the text they decode to."""
    return round_trip(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


STAGES = [
    ("toxicity", toxicity),
    ("minhash_near_dedup", near_dedup),
    ("suffix_array_dedup", suffix_dedup),
    ("benchmark_decontamination", decontaminate),
    ("sentencepiece", sentencepiece),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
