"""What is done with a ranking: documents of topics, grouping, personal order, samples, time lines, sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.operators.detect import top_topics
from tagsurge.operators.graph import ranked_components
from tagsurge.operators.history import densify_history, score_history
from tagsurge.operators.seeds import choose_seeds
from tagsurge.operators.tagging import bounded_broadcast
from tagsurge.operators.windows import assign_evaluations, evaluation_calendar, qualify_tags, tag_stats, window_sizes
from tagsurge.plans.stored import stored


def window_tags(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, doc, tag) of every window."""
    return assign_evaluations(tagged, cfg).select("e", "doc", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag"))


def topic_documents(ranking: DataFrame, tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, rank, doc): documents that carry both tags of a ranked pair."""
    tags = window_tags(tagged, cfg)
    first = ranking.select("e", "rank", F.col("t1").alias("tag"), "t2").join(tags, ["e", "tag"]).select("e", "rank", "doc", F.col("t2").alias("tag"))
    return first.join(tags, ["e", "doc", "tag"]).select("e", "rank", "doc")


def group_documents(ranking: DataFrame, tagged: DataFrame, cfg: DetectorConfig, separator: str = ",") -> DataFrame:
    """(e, rank, doc): documents that carry all tags of a ranked set, given as joined text."""
    each = ranking.select("e", "rank", F.explode(F.split("tags", separator)).alias("tag"), F.size(F.split("tags", separator)).alias("size"))
    held = each.join(window_tags(tagged, cfg), ["e", "tag"]).groupBy("e", "rank", "doc", "size").agg(F.count("*").alias("held"))
    return held.where("held = size").select("e", "rank", "doc")


def diversify(ranking: DataFrame, tagged: DataFrame, cfg: DetectorConfig, percent: int = 80, overlap: str = "jaccard") -> DataFrame:
    """(e, rank, tags, members, score): pairs that share documents merge into sets, over all links.

    Two pairs are linked when they share at least ``percent`` of their documents: of both together
    (jaccard), of the smaller (min), or of each of the two (both). A set takes its best pair's score.
    """
    docs = topic_documents(ranking, tagged, cfg)
    sizes = docs.groupBy("e", "rank").agg(F.count("*").alias("c"))
    a, b = (docs.select("e", "doc", F.col("rank").alias(f"r{k}")) for k in "ab")
    met = a.join(b, ["e", "doc"]).where("ra < rb").groupBy("e", "ra", "rb").agg(F.count("*").alias("m"))
    sa, sb = (sizes.select("e", F.col("rank").alias(f"r{k}"), F.col("c").alias(f"c{k}")) for k in "ab")
    whole = {"jaccard": F.col("ca") + F.col("cb") - F.col("m"), "min": F.least("ca", "cb"), "both": F.greatest("ca", "cb")}[overlap]
    links = met.join(sa, ["e", "ra"]).join(sb, ["e", "rb"]).where(F.col("m") * 100 >= whole * percent).select("e", F.col("ra").alias("src"), F.col("rb").alias("dst"))
    groups = ranked_components(ranking.select("e", F.col("rank").alias("node")), links)
    rows = ranking.join(groups.select("e", F.col("node").alias("rank"), "component"), ["e", "rank"])
    sets = rows.groupBy("e", "component").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list(F.array("t1", "t2"))))).alias("x"), F.max("score").alias("score"), F.count("*").alias("members"))
    order = Window.partitionBy("e").orderBy(F.round("score", 9).desc(), "tags")
    return sets.withColumn("tags", F.array_join("x", ",")).withColumn("rank", F.row_number().over(order)).select("e", "rank", "tags", "members", "score")


def sample_documents(ranking: DataFrame, tagged: DataFrame, cfg: DetectorConfig, n: int) -> DataFrame:
    """The first n documents of each topic, to make sense of it."""
    order = Window.partitionBy("e", "rank").orderBy("doc")
    return topic_documents(ranking, tagged, cfg).withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= n)


def pair_timeline(tagged: DataFrame, t1: str, t2: str, cfg: DetectorConfig) -> DataFrame:
    """(e, n, c1, c2, n12) over all evaluations."""
    has = [F.array_contains("tags", t) for t in (t1, t2)]
    counts = assign_evaluations(tagged, cfg).groupBy("e").agg(F.count_if(has[0]).alias("c1"), F.count_if(has[1]).alias("c2"), F.count_if(has[0] & has[1]).alias("n12"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return evaluation_calendar(window_sizes(tagged, cfg)).join(counts, "e", "left").select("e", "n", zero("c1"), zero("c2"), zero("n12"))


def personalise(ranking: DataFrame, tagged: DataFrame, profile: DataFrame, cfg: DetectorConfig, method: str = "tfidf", smoothing: float = 0.5) -> DataFrame:
    """(e, rank, t1, t2, affinity, personal_rank): topics by how their documents' tags suit a profile (tag, weight).

    tfidf: sum of weight * share of the topic's tags * ln(documents / documents with the tag).
    lm: log likelihood of the profile under the topic's tag shares, smoothed by those of all documents.
    """
    tags = window_tags(tagged, cfg)
    terms = topic_documents(ranking, tagged, cfg).join(tags, ["e", "doc"]).groupBy("e", "rank", "tag").agg(F.count("*").alias("tf"))
    lengths = terms.groupBy("e", "rank").agg(F.sum("tf").alias("length"))
    every = tagged.select("doc", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag")).groupBy("tag").agg(F.count("*").alias("df"))
    total = tagged.agg(F.count("*").alias("docs"))
    mass = every.agg(F.sum("df").alias("mass"))
    wanted = profile.groupBy("tag").agg(F.sum("weight").alias("weight")).join(every, "tag").join(F.broadcast(total.join(mass)))
    share = F.col("tf") / F.col("length")
    if method == "tfidf":
        part, absent = F.col("weight") * share * F.log(F.col("docs") / F.col("df")), F.lit(0.0)
    else:
        background = F.lit(smoothing) * F.col("df") / F.col("mass")
        part, absent = F.col("weight") * F.log(F.lit(1 - smoothing) * share + background), F.col("weight") * F.log(background)
    # Only tags that a topic's documents have are joined. What the profile's other tags add is the same for all topics: one
    # sum over the profile, from which the joined tags' own parts are taken out again.
    every_topic = wanted.agg(F.coalesce(F.sum(absent), F.lit(0.0)).alias("base"), F.count("*").alias("asked")).where("asked > 0").select("base")
    met = terms.join(bounded_broadcast(wanted, "tag"), "tag").join(lengths, ["e", "rank"])
    gained = met.groupBy("e", "rank").agg(F.array_sort(F.collect_list(F.struct("tag", (part - absent).alias("x")))).alias("parts"))
    gained = gained.select("e", "rank", F.aggregate("parts", F.lit(0.0), lambda s, p: s + p["x"]).alias("gain"))
    fit = lengths.join(F.broadcast(every_topic)).join(gained, ["e", "rank"], "left").select("e", "rank", F.round(F.col("base") + F.coalesce("gain", F.lit(0.0)), 9).alias("affinity"))
    order = Window.partitionBy("e").orderBy(F.col("affinity").desc(), "rank")
    return ranking.select("e", "rank", "t1", "t2").join(fit, ["e", "rank"]).withColumn("personal_rank", F.row_number().over(order))


def weighted_documents(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, doc, tags, m): documents of a window with the same tags as one row that counts m times, under a number of its own."""
    tags = F.array_sort(F.array_distinct(F.array_compact(F.coalesce("tags", F.array().cast("array<string>")))))
    return assign_evaluations(tagged, cfg).groupBy("e", tags.alias("tags")).agg(F.count("*").alias("m")).select("e", F.monotonically_increasing_id().alias("doc"), "tags", "m")


def counted_sets(tags: DataFrame, kept: DataFrame, size: int, min_docs: int, partners: DataFrame | None = None) -> DataFrame:
    """(e, t1..tn, n12): sets of ``size`` tags in more than ``min_docs`` documents. ``tags``: (e, doc, tag, m); ``kept``: tags (e, tag) that count;
    ``partners``: the later tags (e, t1, partners) that may follow a first one, all where not given.

    Of a document, each first tag goes with the later ones to the first tag's task, where the sets are made and counted: what is
    shuffled grows with the square of a document's tags at most, and never holds a row a document and set.
    """
    held = tags.join(kept, ["e", "tag"]).groupBy("e", "doc").agg(F.array_sort(F.collect_list("tag")).alias("rest"), F.max("m").alias("m"))
    rows = held.where(F.size("rest") >= size)
    keys = [f"t{k}" for k in range(1, size + 1)]
    for k, key in enumerate(keys[:-1], 1):
        tail = F.slice("rest", F.col("at") + 2, F.size("rest"))
        rows = rows.select("e", *keys[: k - 1], "m", "rest", F.posexplode("rest").alias("at", key)).select("e", *keys[:k], "m", tail.alias("rest")).where(F.size("rest") >= size - k)
        if k == 1:
            rows = rows.repartition("e", "t1")
            if partners is not None:
                rows = rows.join(partners, ["e", "t1"]).select("e", "t1", "m", F.array_intersect("rest", "partners").alias("rest")).where(F.size("rest") >= size - 1)
    grown = rows.select("e", *keys[:-1], "m", F.explode("rest").alias(keys[-1]))
    return grown.groupBy("e", *keys).agg(F.sum("m").alias("n12")).where(F.col("n12") > min_docs)


def scored_sets(tagged: DataFrame, cfg: DetectorConfig, size: int = 3) -> DataFrame:
    """Topics of ``size`` tags: (e, t1..tn, n12 = documents with all, corr, pop, n, pred, err, raw, score).

    A set occurs no more often than its pairs, so only tags related to its first one are looked at. Documents are
    read once and written down with those of the same tags as one; related pairs are written down too.
    """
    docs = stored(weighted_documents(tagged, cfg), "weighted")
    tags = docs.select("e", "doc", F.explode("tags").alias("tag"), "m")
    sizes, stats = docs.groupBy("e").agg(F.sum("m").alias("n")), tags.groupBy("e", "tag").agg(F.sum("m").alias("c"))
    qualified = qualify_tags(stats, cfg.min_docs)
    seeds = choose_seeds(qualified, cfg, stats)
    support = stored(counted_sets(tags, qualified.select("e", "tag"), 2, cfg.min_docs), "support")
    related = support.select("e", F.explode(F.array("t1", "t2")).alias("tag")).distinct()
    keys = [f"t{k}" for k in range(1, size + 1)]
    counted = counted_sets(tags, related, size, cfg.min_docs, support.groupBy("e", "t1").agg(F.collect_list("t2").alias("partners")))

    if size == 3:
        sets = counted
        for a, b in (("t1", "t2"), ("t1", "t3"), ("t2", "t3")):
            sets = sets.join(support.select("e", F.col("t1").alias(a), F.col("t2").alias(b), F.col("n12").alias(f"n_{a}{b}")), ["e", a, b])
        for t in keys:
            sets = sets.join(stats.select("e", F.col("tag").alias(t), F.col("c").alias(f"c_{t}")), ["e", t])
        any_of = F.col("c_t1") + F.col("c_t2") + F.col("c_t3") - F.col("n_t1t2") - F.col("n_t1t3") - F.col("n_t2t3") + F.col("n12")
        sets = sets.withColumn("any", any_of)
    else:
        spread = counted.select("e", *keys, F.explode(F.array(*keys)).alias("tag")).join(tags, ["e", "tag"])
        sets = counted.join(spread.select("e", *keys, "doc", "m").distinct().groupBy("e", *keys).agg(F.sum("m").alias("any")), ["e", *keys])
    chosen = seeds.where("is_seed").select("e", "tag")
    marked = sets.select("e", *keys, F.explode(F.array(*keys)).alias("tag")).join(chosen, ["e", "tag"]).select("e", *keys).distinct()
    kept = sets.join(marked, ["e", *keys], "left_semi").join(sizes, "e")
    measured = kept.withColumn("corr", F.col("n12") / F.col("any") * (F.col("n12") / F.col("n"))).withColumn("pop", F.col("n12") / F.col("n"))
    return score_history(densify_history(measured, evaluation_calendar(sizes), cfg.rho, tuple(keys)), cfg, tuple(keys))


def detect_emergent_sets(tagged: DataFrame, cfg: DetectorConfig, size: int = 3) -> DataFrame:
    """(e, rank, t1..tn, n12, corr, pred, score)."""
    if size < 3:
        raise ValueError("sets of two are pairs: use detect_emergent")
    keys = tuple(f"t{k}" for k in range(1, size + 1))
    return top_topics(scored_sets(tagged, cfg, size), cfg.k, keys).select("e", "rank", *keys, "n12", "corr", "pred", "score")
