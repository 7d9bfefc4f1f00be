"""Seed tags: those among the qualified tags of a window that pairs must contain."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig


def _marked(stats: DataFrame, by: list[Column], percent: int | None, count: int | None) -> DataFrame:
    """seed_rank by the order, ties by tag; is_seed for the first ``count``, or ``percent`` rounded up."""
    each = Window.partitionBy("e")
    ranked = stats.withColumn("seed_rank", F.row_number().over(each.orderBy(*by, "tag")))
    if count is not None:
        return ranked.withColumn("is_seed", F.col("seed_rank") <= count)
    bound = F.floor((F.count("*").over(each) * percent + 99) / 100)
    return ranked.withColumn("is_seed", F.col("seed_rank") <= bound)


def _cut(stats: DataFrame, value: Column, percent: int | None, count: int | None) -> DataFrame:
    """is_seed as :func:`_marked` has it for the order by ``value``, without ranking a window's tags.

    How many tags have each value tells at which value the seeds end. Tags above it are seeds; only those of that
    value are put in order. The others are dealt over many groups that need none.
    """
    if count == 0:
        return stats.withColumn("is_seed", F.lit(False))
    held = stats.withColumn("_value", value)
    tall, each = Window.partitionBy("e").orderBy(F.col("_value").desc()), Window.partitionBy("e")
    sizes = held.groupBy("e", "_value").agg(F.count("*").alias("m")).withColumn("until", F.sum("m").over(tall))
    bound = F.lit(count) if count is not None else F.floor((F.sum("m").over(each) * percent + 99) / 100)
    left = F.col("bound") - F.col("until") + F.col("m")
    cut = sizes.withColumn("bound", bound).where((left > 0) & (F.col("bound") <= F.col("until"))).select("e", F.col("_value").alias("_cut"), left.alias("_left"))
    placed = held.join(cut, "e", "left")
    tie = F.coalesce(F.col("_value") == F.col("_cut"), F.lit(False))
    among = Window.partitionBy("e", F.when(tie, F.lit(-1)).otherwise(F.pmod(F.xxhash64("tag"), F.lit(1024)))).orderBy("tag")
    first = F.row_number().over(among) <= F.col("_left")
    return placed.withColumn("is_seed", F.col("_cut").isNull() | (F.col("_value") > F.col("_cut")) | (tie & first)).drop("_value", "_cut", "_left")


def seeds_by_popularity(stats: DataFrame, percent: int | None = None, count: int | None = None) -> DataFrame:
    return _marked(stats, [F.col("c").desc()], percent, count)


def with_change(stats: DataFrame, everything: DataFrame | None = None) -> DataFrame:
    """change: a tag's documents less those of the evaluation before; a tag not there then had none."""
    past = (everything if everything is not None else stats).select((F.col("e") + 1).alias("e"), "tag", F.col("c").alias("before"))
    return stats.join(past, ["e", "tag"], "left").withColumn("change", F.col("c") - F.coalesce("before", F.lit(0))).drop("before")


def seeds_by_volatility(stats: DataFrame, percent: int | None = None, count: int | None = None, signed: bool = False, everything: DataFrame | None = None) -> DataFrame:
    """By the first derivative of popularity, in size unless ``signed``."""
    moved = F.col("change") if signed else F.abs("change")
    return _marked(with_change(stats, everything), [moved.desc()], percent, count)


def seeds_by_mix(stats: DataFrame, percent: int | None = None, count: int | None = None, weight: float = 0.5, everything: DataFrame | None = None) -> DataFrame:
    """By the weighted sum of the percent ranks of popularity and volatility."""
    each = Window.partitionBy("e")
    moved = with_change(stats, everything)
    mixed = F.lit(weight) * F.percent_rank().over(each.orderBy("c")) + F.lit(1 - weight) * F.percent_rank().over(each.orderBy(F.abs("change")))
    return _marked(moved.withColumn("mix", F.round(mixed, 9)), [F.col("mix").desc()], percent, count)


def seeds_all(stats: DataFrame) -> DataFrame:
    return stats.withColumn("seed_rank", F.lit(1)).withColumn("is_seed", F.lit(True))


def choose_seeds(qualified: DataFrame, cfg: DetectorConfig, everything: DataFrame | None = None, ranked: bool = False) -> DataFrame:
    """Qualified tags with is_seed, and with seed_rank where ``ranked`` asks for it, which sorts each window."""
    if cfg.seed_mode == "all" or cfg.seed_mode == "popularity" and cfg.seed_count is None and cfg.seed_percent >= 100:
        return seeds_all(qualified)
    size = {"percent": cfg.seed_percent, "count": cfg.seed_count}
    if cfg.seed_mode == "popularity":
        return seeds_by_popularity(qualified, **size) if ranked else _cut(qualified, F.col("c"), **size)
    if cfg.seed_mode == "volatility":
        return seeds_by_volatility(qualified, everything=everything, **size) if ranked else _cut(with_change(qualified, everything), F.abs("change"), **size)
    if cfg.seed_mode == "mix":
        return seeds_by_mix(qualified, weight=cfg.mix_weight, everything=everything, **size)
    raise ValueError(f"unknown seed mode {cfg.seed_mode}")


def initial_pairs(seeds: DataFrame, ordered: bool = False) -> DataFrame:
    """(e, n_tags, n_seeds, initial_pairs): pairs of a qualified tag and a seed, counted without making them."""
    t, s = F.col("n_tags"), F.col("n_seeds")
    pairs = t * s if ordered else s * (t - s) + F.floor(s * (s - 1) / 2)
    counted = seeds.groupBy("e").agg(F.count("*").alias("n_tags"), F.count_if("is_seed").alias("n_seeds"))
    return counted.withColumn("initial_pairs", pairs.cast("bigint"))
