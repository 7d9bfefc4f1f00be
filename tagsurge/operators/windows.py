"""Evaluations: which windows a document is active in, and statistics per window.

Evaluation e covers the seconds [(e + 1) * slide - window, (e + 1) * slide). Statistics are counted
once a pane (the greatest common part of window and slide) and spread over the windows it is in.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig


def with_pane(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    return tagged.withColumn("pane", F.floor(F.unix_seconds("ts") / cfg.pane).cast("bigint"))


def panes_to_windows(stats: DataFrame, cfg: DetectorConfig, keys: list[str], count: str) -> DataFrame:
    """(pane, keys, count) to (e, keys, count); a pane's counts are added to every window it lies in."""
    if cfg.tumbling:
        return stats.withColumnRenamed("pane", "e")
    begins = F.col("pane") * cfg.pane
    first, last = F.floor(begins / cfg.step).cast("bigint"), (F.floor((begins + cfg.window) / cfg.step) - 1).cast("bigint")
    spread = stats.where(first <= last).select(F.explode(F.sequence(first, last)).alias("e"), *keys, count)
    return spread.groupBy("e", *keys).agg(F.sum(count).alias(count))


def assign_evaluations(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """One row a document and evaluation in which it is active."""
    if cfg.tumbling:
        return with_pane(tagged, cfg).withColumnRenamed("pane", "e")
    seconds = F.unix_seconds("ts")
    first, last = F.floor(seconds / cfg.step).cast("bigint"), (F.floor((seconds + cfg.window) / cfg.step) - 1).cast("bigint")
    return tagged.where(first <= last).withColumn("e", F.explode(F.sequence(first, last)))


def window_sizes(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, n): documents of each window that has any."""
    return panes_to_windows(with_pane(tagged, cfg).groupBy("pane").agg(F.count("*").alias("n")), cfg, [], "n")


def evaluation_calendar(sizes: DataFrame) -> DataFrame:
    """(e, n) of all evaluations from the first to the last, empty ones with n = 0."""
    span = sizes.agg(F.min("e").alias("lo"), F.max("e").alias("hi")).where("lo is not null")
    return span.select(F.explode(F.sequence("lo", "hi")).alias("e")).join(sizes, "e", "left").select("e", F.coalesce("n", F.lit(0)).alias("n"))


def doc_tags(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(pane, doc, tag): each document's distinct tags."""
    clean = F.array_distinct(F.array_compact("tags"))
    return with_pane(tagged, cfg).select("pane", "doc", F.explode(clean).alias("tag"))


def tag_stats(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, tag, c): documents of each window with the tag."""
    return panes_to_windows(doc_tags(tagged, cfg).groupBy("pane", "tag").agg(F.count("*").alias("c")), cfg, ["tag"], "c")


def with_popularity(stats: DataFrame, sizes: DataFrame) -> DataFrame:
    return stats.join(sizes, "e").withColumn("pop", F.col("c") / F.col("n"))


def qualify_tags(stats: DataFrame, min_docs: int) -> DataFrame:
    """Tags in more than ``min_docs`` documents; the rest is noise."""
    return stats.where(F.col("c") > min_docs)


def drop_repeated_documents(tagged: DataFrame) -> DataFrame:
    """One row a document id, for sources that deliver documents twice."""
    return tagged.dropDuplicates(["doc"])


def in_sample(key: Column, percent: int | Column) -> Column:
    """Whether a hash of the key falls in the first ``percent`` of 100 shares: the same documents in every run and engine."""
    return F.conv(F.substring(F.md5(key.cast("string")), 1, 8), 16, 10).cast("bigint") % 100 < percent


def sample_stream(tagged: DataFrame, percent: int) -> DataFrame:
    """A share of the documents, by their ids."""
    return tagged.where(in_sample(F.col("doc"), percent))


def sample_strata(rows: DataFrame, stratum: Column, percents: dict[str, int], key: Column) -> DataFrame:
    """A share of each stratum of its own; strata that are not named are left out."""
    share = F.coalesce(*[F.when(stratum == name, F.lit(p)) for name, p in percents.items()], F.lit(0))
    return rows.where(in_sample(key, share))
