"""The detector: from tagged documents to the topics of each evaluation, in one lazy plan."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.operators.history import densify_history, score_history
from tagsurge.operators.pairs import measured, related_pairs
from tagsurge.operators.seeds import choose_seeds
from tagsurge.operators.windows import evaluation_calendar, qualify_tags, tag_stats, window_sizes


def scored_pairs(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, t1, t2, n12, corr, pop, n, last_found, pred, err, raw, score) of all stored pairs."""
    sizes = window_sizes(tagged, cfg)
    stats = tag_stats(tagged, cfg)
    seeds = choose_seeds(qualify_tags(stats, cfg.min_docs), cfg, stats)
    pairs = measured(related_pairs(tagged, seeds, cfg), sizes, cfg)
    return score_history(densify_history(pairs, evaluation_calendar(sizes), cfg.rho), cfg)


def top_topics(scored: DataFrame, k: int, keys: tuple[str, ...] = ("t1", "t2"), warmup: int = 0) -> DataFrame:
    """The k best topics of each evaluation; scores equal to 9 digits are ordered by their tags."""
    if warmup:
        start = scored.agg(F.min("e").alias("start"))
        scored = scored.join(F.broadcast(start)).where(F.col("e") >= F.col("start") + warmup).drop("start")
    order = Window.partitionBy("e").orderBy(F.round("score", 9).desc(), *keys)
    return scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def detect_emergent(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, rank, t1, t2, n12, corr, pred, score)."""
    return top_topics(scored_pairs(tagged, cfg), cfg.k, warmup=cfg.warmup).select("e", "rank", "t1", "t2", "n12", "corr", "pred", "score")


def sweep_seeds(tagged: DataFrame, cfg: DetectorConfig, percents: list[int]) -> DataFrame:
    """Rankings of several seed shares from one pass over the pairs: (percent, e, rank, t1, t2, score).

    Seeds only decide which pairs are kept: a pair is in a share where the better of its tags' seed
    ranks is. Histories are kept apart by share.
    """
    sizes = window_sizes(tagged, cfg)
    qualified = qualify_tags(tag_stats(tagged, cfg), cfg.min_docs)
    each = Window.partitionBy("e")
    ranked = qualified.withColumn("seed_rank", F.row_number().over(each.orderBy(F.col("c").desc(), "tag"))).withColumn("total", F.count("*").over(each))
    pairs = measured(related_pairs(tagged, ranked.withColumn("is_seed", F.lit(True)), cfg), sizes, cfg)
    r1, r2 = (ranked.select("e", F.col("tag").alias(f"t{k}"), F.col("seed_rank").alias(f"r{k}"), F.col("total").alias(f"total{k}")) for k in "12")
    placed = pairs.join(r1, ["e", "t1"]).join(r2, ["e", "t2"])
    shares = placed.withColumn("percent", F.explode(F.array(*[F.lit(p) for p in percents]))).where(F.least("r1", "r2") <= F.floor((F.col("total1") * F.col("percent") + 99) / 100))
    keys = ("percent", "t1", "t2")
    scored = score_history(densify_history(shares, evaluation_calendar(sizes), cfg.rho, keys), cfg, keys)
    order = Window.partitionBy("percent", "e").orderBy(F.round("score", 9).desc(), "t1", "t2")
    return scored.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= cfg.k).select("percent", "e", "rank", "t1", "t2", "score")


def detect_brute(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """The same ranking from document sets and all pairs of tags; for tests on small inputs only."""
    sizes = window_sizes(tagged, cfg)
    from tagsurge.operators.windows import assign_evaluations

    docs = assign_evaluations(tagged, cfg).select("e", "doc", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag"))
    sets = docs.groupBy("e", "tag").agg(F.collect_set("doc").alias("s")).where(F.size("s") > cfg.min_docs)
    stats = sets.select("e", "tag", F.size("s").cast("bigint").alias("c"))
    seeds = choose_seeds(stats, cfg).select("e", "tag", "is_seed")
    a, b = (sets.join(seeds, ["e", "tag"]).select("e", F.col("tag").alias(f"t{k}"), F.col("s").alias(f"s{k}"), F.col("is_seed").alias(f"i{k}")) for k in "12")
    both = a.join(b, "e").where("t1 < t2 and (i1 or i2)").withColumn("n12", F.size(F.array_intersect("s1", "s2")).cast("bigint")).where(F.col("n12") > cfg.min_docs)
    pairs = both.withColumn("c1", F.size("s1").cast("bigint")).withColumn("c2", F.size(F.array_union("s1", "s2")) - F.col("c1") + F.col("n12"))
    scored = score_history(densify_history(measured(pairs.select("e", "t1", "t2", "n12", "c1", "c2"), sizes, cfg), evaluation_calendar(sizes), cfg.rho), cfg)
    return top_topics(scored, cfg.k).select("e", "rank", "t1", "t2", "n12", "corr", "pred", "score")
