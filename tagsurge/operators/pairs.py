"""Related pairs: tags that meet in more than ``min_docs`` documents of a window, one of them a seed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.functions.measures import correlation, popularity
from tagsurge.operators.seeds import choose_seeds
from tagsurge.operators.windows import doc_tags, panes_to_windows, qualify_tags, tag_stats, window_sizes


def seed_pairs(alive: DataFrame, at: str) -> DataFrame:
    """(at, t1, t2, c1, c2), a row for each document and pair that holds a seed. ``alive``: (at, doc, tag, c, is_seed).

    A document's tags are gathered once; each of its seeds then meets its other tags row by row, seeds
    only those after them, so a pair is made once, pairs without a seed never, and no row ever holds a document's pairs.
    """
    baskets = alive.groupBy(at, "doc").agg(F.collect_list(F.struct("tag", "c", "is_seed")).alias("tags")).where(F.size("tags") > 1)
    seeds = baskets.select(at, "tags", F.explode("tags").alias("s")).where("s.is_seed")
    met = seeds.select(at, "s", F.explode("tags").alias("y")).where("not y.is_seed or y.tag > s.tag")
    first = F.col("s.tag") < F.col("y.tag")
    side = lambda x, y: F.when(first, F.col(x)).otherwise(F.col(y))
    return met.select(at, side("s.tag", "y.tag").alias("t1"), side("y.tag", "s.tag").alias("t2"), side("s.c", "y.c").alias("c1"), side("y.c", "s.c").alias("c2"))


def related_pairs(tagged: DataFrame, seeds: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, t1, t2, n12, c1, c2) with t1 < t2. ``seeds``: qualified tags (e, tag, c, is_seed).

    Tags below the support are gone before pairs are made, and pairs without a seed are never made. In
    sliding windows pairs are counted a pane, over tags that some window of the pane qualifies and with one that some window has as a seed,
    and matched with each window's seeds after the panes are added up.
    """
    tags = doc_tags(tagged, cfg)
    slim = seeds.select("e", "tag", "c", "is_seed")
    if cfg.tumbling:
        pairs = seed_pairs(tags.withColumnRenamed("pane", "e").join(slim, ["e", "tag"]), "e")
        counted = pairs.groupBy("e", "t1", "t2").agg(F.count("*").alias("n12"), F.max("c1").alias("c1"), F.max("c2").alias("c2"))
        return counted.where(F.col("n12") > cfg.min_docs)
    ends = F.col("e") * cfg.step + cfg.step
    panes = F.sequence(F.floor((ends - cfg.window) / cfg.pane), F.floor(ends / cfg.pane) - 1)
    reach = slim.select("tag", "is_seed", F.explode(panes).alias("pane")).groupBy("pane", "tag").agg(F.max("is_seed").alias("is_seed"), F.lit(0).cast("bigint").alias("c"))
    counted = seed_pairs(tags.join(reach, ["pane", "tag"]), "pane").groupBy("pane", "t1", "t2").agg(F.count("*").alias("n12"))
    pairs = panes_to_windows(counted, cfg, ["t1", "t2"], "n12").where(F.col("n12") > cfg.min_docs)
    side = {s: slim.select("e", F.col("tag").alias(f"t{s}"), F.col("c").alias(f"c{s}"), F.col("is_seed").alias(f"s{s}")) for s in "12"}
    return pairs.join(side["1"], ["e", "t1"]).join(side["2"], ["e", "t2"]).where("s1 or s2").select("e", "t1", "t2", "n12", "c1", "c2")


def bucket_filtered_pairs(tagged: DataFrame, seeds: DataFrame, cfg: DetectorConfig, buckets: int = 1 << 16) -> DataFrame:
    """The same pairs in two passes, for vocabularies whose pairs do not fit: hash buckets are counted
    first, then only pairs of buckets above the support. A bucket never counts less than its pairs,
    so none is lost."""
    alive = doc_tags(tagged, cfg).withColumnRenamed("pane", "e").join(seeds.select("e", "tag", "c", "is_seed"), ["e", "tag"])
    pairs = seed_pairs(alive, "e").withColumn("b", F.pmod(F.xxhash64("t1", "t2"), F.lit(buckets)))
    full = pairs.groupBy("e", "b").agg(F.count("*").alias("m")).where(F.col("m") > cfg.min_docs).select("e", "b")
    counted = pairs.join(full, ["e", "b"], "left_semi").groupBy("e", "t1", "t2").agg(F.count("*").alias("n12"), F.max("c1").alias("c1"), F.max("c2").alias("c2"))
    return counted.where(F.col("n12") > cfg.min_docs)


def measured(pairs: DataFrame, sizes: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """Adds n, corr and pop."""
    c = F.col
    with_n = pairs.join(sizes, "e")
    return with_n.withColumn("corr", correlation(c("n12"), c("c1"), c("c2"), c("n"), cfg.corr_kind)).withColumn("pop", popularity(c("n12"), c("n")))


def pair_stats(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """From tagged documents to (e, t1, t2, n12, c1, c2, n, corr, pop)."""
    stats = tag_stats(tagged, cfg)
    seeds = choose_seeds(qualify_tags(stats, cfg.min_docs), cfg, stats)
    return measured(related_pairs(tagged, seeds, cfg), window_sizes(tagged, cfg), cfg)


def series_correlation(stats: DataFrame, sizes: DataFrame, min_docs: int) -> DataFrame:
    """(t1, t2, corr, covar): Pearson correlation of two tags' frequency series; the alternative the
    method does without. Tags that qualify somewhere; evaluations where a tag is missing count 0.

    From sums alone: for n evaluations, products only meet where both tags occur.
    """
    n = sizes.agg((F.max("e") - F.min("e") + 1).cast("double").alias("evals"))
    chosen = stats.where(F.col("c") > min_docs).select("tag").distinct()
    kept = stats.join(chosen, "tag", "left_semi")
    sums = kept.groupBy("tag").agg(F.sum("c").cast("double").alias("s"), F.sum(F.col("c") * F.col("c")).cast("double").alias("q"))
    a, b = (kept.select("e", F.col("tag").alias(f"t{k}"), F.col("c").alias(f"x{k}")) for k in "12")
    cross = a.join(b, "e").where("t1 < t2").groupBy("t1", "t2").agg(F.sum(F.col("x1") * F.col("x2")).cast("double").alias("xy"))
    s1, s2 = (sums.select(F.col("tag").alias(f"t{k}"), F.col("s").alias(f"s{k}"), F.col("q").alias(f"q{k}")) for k in "12")
    joined = cross.join(s1, "t1").join(s2, "t2").join(F.broadcast(n))
    m = F.col("evals")
    top = m * F.col("xy") - F.col("s1") * F.col("s2")
    low = F.sqrt(m * F.col("q1") - F.col("s1") * F.col("s1")) * F.sqrt(m * F.col("q2") - F.col("s2") * F.col("s2"))
    return joined.select("t1", "t2", F.when(low > 0, top / low).alias("corr"), (top / (m * m)).alias("covar"))
