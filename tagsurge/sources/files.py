"""File and demo sources of raw documents, and sinks of rankings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

DOCUMENT_SCHEMA = "doc bigint, ts timestamp, text string"


def read_documents(spark: SparkSession, path: str, kind: str = "parquet", schema: str = DOCUMENT_SCHEMA, **options) -> DataFrame:
    """Documents from parquet, json or csv files under a declared schema; for text files each line is a ``value``."""
    if kind == "text":
        return spark.read.text(path)
    return spark.read.schema(schema).options(**options).format(kind).load(path)


def rate_source(spark: SparkSession, rows_a_second: int = 10) -> DataFrame:
    """A demo stream of tagged documents made from a counter."""
    return spark.readStream.format("rate").option("rowsPerSecond", rows_a_second).load().selectExpr("value AS doc", "timestamp AS ts", "array(concat('t', value % 5), concat('t', value % 7)) AS tags")


def socket_source(spark: SparkSession, host: str, port: int) -> DataFrame:
    """A demo stream of lines from a socket, each a document numbered by the hash of its time and text; its tags are its words."""
    lines = spark.readStream.format("socket").options(host=host, port=port, includeTimestamp=True).load()
    return lines.selectExpr("xxhash64(timestamp, value) AS doc", "timestamp AS ts", "filter(split(lower(value), '[^a-z0-9]+'), w -> w <> '') AS tags")


def write_ranking(ranking: DataFrame, path: str) -> None:
    """A folder a evaluation; a rerun replaces the evaluations it has and no others."""
    ranking.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("e").parquet(path)


def changed_topics(now: DataFrame, before: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(appeared, vanished) topics between two rankings, for pushing differences only."""
    a, b = now.select("t1", "t2"), before.select("t1", "t2")
    return a.exceptAll(b), b.exceptAll(a)
