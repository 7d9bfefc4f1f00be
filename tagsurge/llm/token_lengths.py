"""Exact length histogram: how many documents encode to each length, and what every context limit keeps.

Documents are encoded whole; only (length, count) pairs are shuffled, pre-aggregated in each task.
Suffix sums over the histogram then answer, for every limit, how many documents exceed it, what
all documents hold when cut to it, and which quantile it is. The sums run in two levels (stretches
of lengths, then within a stretch), so no task sorts the whole histogram.

Defined results: a null text counts as empty, of length 0; no documents give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.llm.common import ship

STRETCH = 256
_ENCODINGS: dict = {}


def _encoding(path: str, pattern: str):
    if path not in _ENCODINGS:
        import base64

        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
        _ENCODINGS[path] = tiktoken.Encoding("lengths", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return _ENCODINGS[path]


def encoded_lengths(docs: DataFrame, path: str, pattern: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_tokens) of every whole text under a byte-pair vocabulary of ranks."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = _encoding(path, pattern).encode_ordinary
        for batch in batches:
            n = [len(encode(t)) if t else 0 for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64())], names=[key, "n_tokens"])

    return docs.select(F.col(key).cast("bigint").alias(key), text).mapInArrow(run, f"`{key}` bigint, n_tokens bigint")


def length_histogram(lengths: DataFrame) -> DataFrame:
    """(n_tokens, n_docs): how many documents have each length."""
    return lengths.groupBy("n_tokens").agg(F.count("*").alias("n_docs"))


def context_limits(histogram: DataFrame) -> DataFrame:
    """One row per occurring length, as a context limit.

    docs_longer: documents over the limit; tokens_within: ids of documents that fit whole;
    truncated_total: ids of all documents when each is cut to the limit; docs_share: share of
    documents that fit (the limit is that quantile of the lengths). Give a histogram that is written
    somewhere: it is read twice, once for its two totals.
    """
    rows = histogram.withColumn("stretch", F.floor(F.col("n_tokens") / STRETCH)).withColumn("ids", F.col("n_tokens") * F.col("n_docs"))
    over = Window.orderBy(F.col("stretch").desc()).rowsBetween(Window.unboundedPreceding, -1)
    sums = rows.groupBy("stretch").agg(F.sum("n_docs").alias("d"), F.sum("ids").alias("t"))
    later = sums.select("stretch", F.coalesce(F.sum("d").over(over), F.lit(0)).alias("later_docs"), F.coalesce(F.sum("t").over(over), F.lit(0)).alias("later_ids"))
    total = sums.agg(F.coalesce(F.sum("d"), F.lit(0)).alias("d"), F.coalesce(F.sum("t"), F.lit(0)).alias("t")).first()
    inside = Window.partitionBy("stretch").orderBy(F.col("n_tokens").desc()).rowsBetween(Window.unboundedPreceding, -1)
    longer = rows.join(later, "stretch").withColumns({"all_docs": F.lit(total.d).cast("bigint"), "all_ids": F.lit(total.t).cast("bigint")})
    longer = longer.withColumn("docs_longer", F.col("later_docs") + F.coalesce(F.sum("n_docs").over(inside), F.lit(0))).withColumn("ids_longer", F.col("later_ids") + F.coalesce(F.sum("ids").over(inside), F.lit(0)))
    within = F.col("all_ids") - F.col("ids_longer")
    return longer.select(
        "n_tokens", "n_docs", "docs_longer", within.alias("tokens_within"), (within + F.col("docs_longer") * F.col("n_tokens")).alias("truncated_total"),
        ((F.col("all_docs") - F.col("docs_longer")) / F.col("all_docs")).alias("docs_share"), "all_docs", "all_ids",
    )


def at_limit(limits: DataFrame, limit: int) -> DataFrame:
    """What any limit keeps, from the nearest occurring lengths: one row."""
    up = F.col("n_tokens") <= limit
    return limits.agg(
        F.coalesce(F.max(F.when(up, F.col("tokens_within"))), F.lit(0)).alias("tokens_within"),
        F.coalesce(F.min(F.when(up, F.col("docs_longer"))), F.max("all_docs"), F.lit(0)).alias("docs_longer"),
    ).withColumn("truncated_total", F.col("tokens_within") + F.col("docs_longer") * limit)


def quantile(limits: DataFrame, share: float) -> DataFrame:
    """The smallest length that at least this share of the documents does not exceed: one row."""
    return limits.where(F.col("docs_share") >= share).agg(F.min("n_tokens").alias("n_tokens"))
