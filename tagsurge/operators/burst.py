"""The burst-group baseline: tags above their forecast, grouped by co-occurrence; and plainer rankings."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.functions.measures import forecast, prediction_error
from tagsurge.operators.graph import components
from tagsurge.operators.history import Past, densify_history
from tagsurge.operators.pairs import related_pairs
from tagsurge.operators.windows import assign_evaluations, evaluation_calendar, qualify_tags, tag_stats, window_sizes


def bursty_tags(stats: DataFrame, sizes: DataFrame, cfg: DetectorConfig, frequency: str = "count") -> DataFrame:
    """(e, tag, freq, pred, burstiness) of tags whose frequency exceeds its forecast.

    A tag in too few documents counts as not found; histories are kept as those of pairs are.
    """
    found = qualify_tags(stats, cfg.min_docs).join(sizes, "e")
    found = found.withColumn("freq", F.col("c").cast("double") if frequency == "count" else F.col("c") / F.col("n"))
    past = Past(("tag",))
    rows = densify_history(found.select("e", "tag", "freq"), evaluation_calendar(sizes), cfg.rho, ("tag",), ("freq",))
    rows = rows.withColumn("pred", forecast(past.lags("freq", 1, cfg.rho), cfg.weights()))
    rows = rows.withColumn("burstiness", prediction_error(F.col("freq"), F.col("pred")))
    return rows.where(F.col("burstiness") > 0).select("e", "tag", "freq", "pred", "burstiness")


def bursty_graph(tagged: DataFrame, bursty: DataFrame, cfg: DetectorConfig, edge_min: int | None = None) -> DataFrame:
    """(e, src, dst, n12): bursty tags that meet in more than ``edge_min`` documents (min_docs unless given)."""
    nodes = bursty.select("e", "tag", F.lit(0).cast("bigint").alias("c"), F.lit(True).alias("is_seed"))
    pairs = related_pairs(tagged, nodes, replace(cfg, min_docs=cfg.min_docs if edge_min is None else edge_min))
    return pairs.select("e", F.col("t1").alias("src"), F.col("t2").alias("dst"), "n12")


def group_bursty(edges: DataFrame, bursty: DataFrame) -> DataFrame:
    """(e, tag, component): disjoint groups, single tags too; named by their first tag."""
    found = components(bursty.select("e", F.col("tag").alias("node")), edges.select("e", "src", "dst"))
    return found.select("e", F.col("node").alias("tag"), "component")


def event_popularity(groups: DataFrame, tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, component, docs, pop): documents that have all tags of the group, and their share of the window."""
    sizes = groups.groupBy("e", "component").agg(F.count("*").alias("size"))
    docs = assign_evaluations(tagged, cfg).select("e", "doc", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag"))
    held = docs.join(groups, ["e", "tag"]).groupBy("e", "component", "doc").agg(F.count("*").alias("held"))
    full = held.join(sizes, ["e", "component"]).where("held = size").groupBy("e", "component").agg(F.count("*").alias("docs"))
    joined = sizes.join(full, ["e", "component"], "left").join(window_sizes(tagged, cfg), "e")
    return joined.select("e", "component", F.coalesce("docs", F.lit(0)).alias("docs"), "n", (F.coalesce("docs", F.lit(0)) / F.col("n")).alias("pop"))


def score_events(groups: DataFrame, bursty: DataFrame, pop: DataFrame) -> DataFrame:
    """(e, component, tags, avg_burstiness, pop, score); a group whose tags never all meet scores 0."""
    mean = groups.join(bursty, ["e", "tag"]).groupBy("e", "component").agg(F.array_sort(F.collect_list(F.struct("tag", "burstiness"))).alias("x"))
    # Added in the order of tags, so that the mean does not depend on partitions.
    total = F.aggregate("x", F.lit(0.0), lambda s, y: s + y["burstiness"])
    mean = mean.select("e", "component", F.array_join("x.tag", ",").alias("tags"), (total / F.size("x")).alias("avg_burstiness"))
    joined = mean.join(pop, ["e", "component"])
    capped = F.when(F.col("pop") >= 1, 1 - 1 / (2 * F.col("n"))).otherwise(F.col("pop"))
    score = F.when(F.col("pop") > 0, F.col("avg_burstiness") / F.abs(F.log(capped))).otherwise(F.lit(0.0))
    return joined.select("e", "component", "tags", "avg_burstiness", "pop", score.alias("score"))


def rank_events(scored: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("e").orderBy(F.round("score", 9).desc(), "tags")
    return scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("e", "rank", "tags", "avg_burstiness", "pop", "score")


def detect_bursts(tagged: DataFrame, cfg: DetectorConfig, edge_min: int | None = None, frequency: str = "count") -> DataFrame:
    """(e, rank, tags, avg_burstiness, pop, score): the k best groups of each evaluation."""
    bursty = bursty_tags(tag_stats(tagged, cfg), window_sizes(tagged, cfg), cfg, frequency)
    groups = group_bursty(bursty_graph(tagged, bursty, cfg, edge_min), bursty)
    return rank_events(score_events(groups, bursty, event_popularity(groups, tagged, cfg)), cfg.k)


def hot_topics(pairs: DataFrame, k: int) -> DataFrame:
    """Pairs by how many documents they share now, whatever was before: what emergence is not."""
    order = Window.partitionBy("e").orderBy(F.col("n12").desc(), "t1", "t2")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("e", "rank", "t1", "t2", "n12")


def trending_tags(stats: DataFrame, k: int, by: str = "c") -> DataFrame:
    """Single tags by popularity (c) or by change since the evaluation before."""
    from tagsurge.operators.seeds import with_change

    rows = with_change(stats) if by == "change" else stats
    order = Window.partitionBy("e").orderBy(F.col(by).desc(), "tag")
    return rows.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("e", "rank", "tag", by)
