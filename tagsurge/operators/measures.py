"""Accuracy and cost measures of rankings."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from tagsurge.config import DetectorConfig
from tagsurge.operators.burst import bursty_tags
from tagsurge.operators.detect import scored_pairs
from tagsurge.operators.pairs import related_pairs
from tagsurge.operators.seeds import choose_seeds, initial_pairs
from tagsurge.operators.windows import assign_evaluations, qualify_tags, tag_stats, window_sizes
from tagsurge.plans.workers import let_workers_import


def judge_by_labels(topic_docs: DataFrame, ranking: DataFrame, labels: DataFrame, system: str) -> DataFrame:
    """(system, judge, e, rank, relevant): a stand-in for user judgements; each evaluation is a judge.

    A topic is relevant when some of its documents are labelled and all of those are of good quality
    and not toxic. It exercises the measures; it does not tell what people find noteworthy.
    """
    marks = labels.groupBy(F.col("doc_id").alias("doc")).agg(F.min("quality").alias("quality"), F.max("toxic").alias("toxic"))
    fit = topic_docs.join(marks, "doc").groupBy("e", "rank").agg(((F.min("quality") == 1) & (F.max("toxic") == 0)).cast("int").alias("relevant"))
    rows = ranking.select("e", "rank").join(fit, ["e", "rank"], "left")
    return rows.select(F.lit(system).alias("system"), F.concat(F.lit("j"), F.col("e").cast("string")).alias("judge"), "e", "rank", F.coalesce("relevant", F.lit(0)).alias("relevant"))


def dedupe_judgements(judged: DataFrame) -> DataFrame:
    """One submission a judge, evaluation, system and rank; of several the one marked relevant."""
    return judged.groupBy("system", "judge", "e", "rank").agg(F.max("relevant").alias("relevant"))


def _cut(judged: DataFrame, most: int) -> DataFrame:
    return judged.withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(most)))).where(F.col("rank") <= F.col("k"))


def precision_at(judged: DataFrame, most: int = 20) -> DataFrame:
    """(system, k, precision): relevant among the first k by k, mean over rankings, k = 1..most."""
    each = _cut(judged, most).groupBy("system", "judge", "e", "k").agg(F.sum("relevant").alias("hits"))
    return each.groupBy("system", "k").agg((F.sum("hits") / (F.count("*") * F.col("k"))).alias("precision"))


def ndcg_rows(judged: DataFrame, most: int = 20) -> DataFrame:
    """(system, judge, e, k, ndcg): binary gains by log2(rank + 1) over those of the best order of the same list."""
    ideal = Window.partitionBy("system", "judge", "e").orderBy(F.col("relevant").desc(), "rank")
    rows = judged.withColumn("ideal", F.row_number().over(ideal))
    gain = lambda r: F.col("relevant") / F.log2(F.col(r) + 1)
    both = rows.withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(most))))
    summed = both.groupBy("system", "judge", "e", "k").agg(F.sum(F.when(F.col("rank") <= F.col("k"), F.round(gain("rank"), 12))).alias("dcg"), F.sum(F.when(F.col("ideal") <= F.col("k"), F.round(gain("ideal"), 12))).alias("best"))
    return summed.select("system", "judge", "e", "k", F.when(F.col("best") > 0, F.col("dcg") / F.col("best")).otherwise(F.lit(0.0)).alias("ndcg"))


def ndcg_at(judged: DataFrame, most: int = 20) -> DataFrame:
    return ndcg_rows(judged, most).groupBy("system", "k").agg(F.avg("ndcg").alias("ndcg"))


def mean_relevant(judged: DataFrame) -> DataFrame:
    """(system, noteworthy): relevant topics a ranking, on average."""
    return judged.groupBy("system", "judge", "e").agg(F.sum("relevant").alias("hits")).groupBy("system").agg(F.avg("hits").alias("noteworthy"))


def quality_ratio(precision: DataFrame, k: int, better: str, other: str) -> DataFrame:
    """One row: precision of one system by that of the other at k."""
    at = precision.where(F.col("k") == k)
    return at.agg(F.max(F.when(F.col("system") == better, F.col("precision"))).alias("a"), F.max(F.when(F.col("system") == other, F.col("precision"))).alias("b")).select("a", "b", F.try_divide("a", "b").alias("ratio"))


def paired_differences(judged: DataFrame, better: str, other: str, k: int = 20, measure: str = "precision") -> DataFrame:
    """(judge, e, d): difference of two systems' precision or NDCG at k in each ranking both were judged on."""
    if measure == "ndcg":
        each = ndcg_rows(judged, k).where(F.col("k") == k).select("system", "judge", "e", F.col("ndcg").alias("p"))
    else:
        each = judged.where(F.col("rank") <= k).groupBy("system", "judge", "e").agg((F.sum("relevant") / k).alias("p"))
    a, b = (each.where(F.col("system") == s).select("judge", "e", F.col("p").alias(c)) for s, c in ((better, "a"), (other, "b")))
    return a.join(b, ["judge", "e"]).select("judge", "e", (F.col("a") - F.col("b")).alias("d"))


def paired_t(differences: DataFrame) -> DataFrame:
    """One row: n, t and degrees of freedom of the paired t-test."""
    s = differences.agg(F.count("d").alias("n"), F.avg("d").alias("mean"), F.stddev_samp("d").alias("sd"))
    return s.select("n", F.try_divide(F.col("mean"), F.col("sd") / F.sqrt("n")).alias("t"), (F.col("n") - 1).alias("df"))


def t_p_value(t: float, df: int) -> float:
    """Two-sided p of Student's t, by the continued fraction of the incomplete beta function."""
    x = df / (df + t * t)
    a, b = df / 2, 0.5
    if x <= 0:
        return 0.0
    if x >= 1:
        return 1.0
    flip = x > (a + 1) / (a + b + 2)
    if flip:
        a, b, x = b, a, 1 - x
    front = math.exp(a * math.log(x) + b * math.log(1 - x) + math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b)) / a
    # The fraction's terms from the far end inwards; 300 of them are more than double precision needs.
    rest = 1.0
    for i in range(300, 0, -1):
        m, odd = divmod(i, 2)
        term = -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1)) if odd else m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m))
        rest = 1 + term / rest
    p = min(1.0, front / rest)
    return 1 - p if flip else p


def fisher(differences: DataFrame, permutations: int = 100_000, seed: int = 1, exact_up_to: int = 16) -> DataFrame:
    """One row (n, permutations, p): share of sign changes whose mean is as far from 0 as the observed one.

    All sign patterns for few rankings, else ``permutations`` seeded draws. The differences, one a
    judged ranking, become one array inside the plan; each trial adds it up with its own signs.
    """
    n = differences.count()
    exact = n <= exact_up_to
    one = differences.agg(F.array_sort(F.collect_list(F.struct("judge", "e", "d"))).alias("x")).select(F.transform("x", lambda r: r["d"]).alias("x"))
    one = one.where(F.size("x") > 0).withColumn("observed", F.abs(F.aggregate("x", F.lit(0.0), lambda s, d: s + d)))

    def positive(i):
        if exact:
            return F.call_function("shiftright", F.col("id"), i).bitwiseAND(F.lit(1)) == 1
        return F.pmod(F.xxhash64(F.lit(seed), "id", i), F.lit(2)) == 1

    signed = F.transform("x", lambda d, i: F.when(positive(i), d).otherwise(-d))
    sums = differences.sparkSession.range(2**n if exact else permutations).join(F.broadcast(one)).select("observed", F.aggregate(signed, F.lit(0.0), lambda s, d: s + d).alias("s"))
    return sums.agg(F.lit(n).alias("n"), F.count("*").alias("permutations"), F.try_divide(F.count_if(F.abs("s") >= F.col("observed") - 1e-9), F.count("*")).alias("p"))


def fisher_agreement(differences: DataFrame, permutations: int = 100_000, errors: float = 5.0) -> DataFrame:
    """One row (n, exact, close): whether the sampled p is within so many standard errors of the exact one."""
    exact, drawn = fisher(differences), fisher(differences, permutations, exact_up_to=0)
    p = F.col("exact")
    both = exact.select("n", F.col("p").alias("exact")).join(drawn.select(F.col("p").alias("drawn")))
    return both.select("n", "exact", (F.abs(F.col("drawn") - p) <= errors * F.sqrt(p * (1 - p) / permutations) + 1 / permutations).alias("close"))


def t_p_values(tests: DataFrame) -> DataFrame:
    """The rows of :func:`paired_t` with their two-sided p: a scalar pandas UDF over a handful of rows, off any hot path."""
    let_workers_import(tests.sparkSession)

    @pandas_udf("double")
    def p_value(t: pd.Series, df: pd.Series) -> pd.Series:
        return pd.Series([t_p_value(float(a), int(b)) if a == a and b > 0 else None for a, b in zip(t, df, strict=True)], dtype="float64")

    return tests.withColumn("p", p_value("t", "df"))


def relative_accuracy(ranking: DataFrame, reference: DataFrame, keys: list[str]) -> DataFrame:
    """One row (evaluations, accuracy): share of the reference's topics that the ranking has too, mean over evaluations."""
    found = reference.select("e", *keys).join(ranking.select("e", *keys), ["e", *keys], "left_semi").groupBy("e").agg(F.count("*").alias("hits"))
    total = reference.groupBy("e").agg(F.count("*").alias("all"))
    return total.join(found, "e", "left").agg(F.count("*").alias("evaluations"), F.avg(F.round(F.coalesce("hits", F.lit(0)) / F.col("all"), 12)).alias("accuracy"))


def soft_accuracy(ranking: DataFrame, reference: DataFrame) -> DataFrame:
    """As relative accuracy for tag sets (``tags`` joined by commas), by the best overlap of sets instead of equality."""
    a, b = (x.select("e", F.col("rank").alias(f"r{k}"), F.split("tags", ",").alias(f"s{k}")) for x, k in ((reference, "a"), (ranking, "b")))
    met = a.join(b, "e", "left").withColumn("fit", F.coalesce(F.size(F.array_intersect("sa", "sb")) / F.size(F.array_union("sa", "sb")), F.lit(0.0)))
    best = met.groupBy("e", "ra").agg(F.max("fit").alias("fit")).groupBy("e").agg(F.avg(F.round("fit", 12)).alias("fit"))
    return best.agg(F.count("*").alias("evaluations"), F.avg(F.round("fit", 12)).alias("accuracy"))


def pair_counters(tagged: DataFrame, cfg: DetectorConfig, variant: str = "psd") -> DataFrame:
    """(e, variant, n_tags, n_docs, initial_pairs, new_related, old_related) of each evaluation.

    Initial pairs are the detector's tags by seeds, the baseline's bursty by bursty tags; old pairs
    are stored but not found now, which the baseline does not have.
    """
    sizes, stats = window_sizes(tagged, cfg), tag_stats(tagged, cfg)
    qualified = qualify_tags(stats, cfg.min_docs)
    tags = qualified.groupBy("e").agg(F.count("*").alias("n_tags"))
    if variant == "bg":
        bursty = bursty_tags(stats, sizes, cfg)
        nodes = bursty.select("e", "tag", F.lit(0).cast("bigint").alias("c"), F.lit(True).alias("is_seed"))
        initial = bursty.groupBy("e").agg(F.count("*").alias("b")).select("e", F.floor(F.col("b") * (F.col("b") - 1) / 2).cast("bigint").alias("initial_pairs"))
        related = related_pairs(tagged, nodes, cfg).groupBy("e").agg(F.count("*").alias("new_related"), F.lit(0).cast("bigint").alias("old_related"))
    else:
        initial = initial_pairs(choose_seeds(qualified, cfg, stats)).select("e", "initial_pairs")
        related = scored_pairs(tagged, cfg).groupBy("e").agg(F.count_if(F.col("n12") > 0).alias("new_related"), F.count_if(F.col("n12") == 0).alias("old_related"))
    rows = sizes.join(tags, "e", "left").join(initial, "e", "left").join(related, "e", "left")
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return rows.select("e", F.lit(variant).alias("variant"), zero("n_tags"), F.col("n").alias("n_docs"), zero("initial_pairs"), zero("new_related"), zero("old_related"))


def initial_pair_share(counters: DataFrame, full: DataFrame) -> DataFrame:
    """One row: the share of all tag pairs that a variant starts from, mean over evaluations that have any."""
    both = counters.select("e", "initial_pairs").join(full.select("e", F.col("initial_pairs").alias("most")), "e").where("most > 0")
    return both.agg(F.avg(F.round(F.col("initial_pairs") / F.col("most"), 12)).alias("share"))


def runtime_by_bucket(run_log: DataFrame, column: str, width: int) -> DataFrame:
    """(bucket, one column of mean seconds a variant): runtimes of evaluations grouped by number of tags or documents."""
    bucket = (F.floor(F.col(column) / width) * width).cast("bigint")
    return run_log.groupBy(bucket.alias("bucket")).pivot("variant").agg(F.avg("seconds"))


def tradeoff_table(runtimes: DataFrame, accuracies: DataFrame) -> DataFrame:
    """(variant, seconds, accuracy)."""
    return runtimes.join(accuracies, "variant").select("variant", "seconds", "accuracy")


def fit_decay(stats: DataFrame, min_peak: int, horizon: int) -> DataFrame:
    """(tag, peak, decay): damping per evaluation after a tag's peak, by least squares through the origin
    of the log ratios; tags whose peak exceeds ``min_peak`` and that were seen within the horizon after it."""
    tops = stats.groupBy("tag").agg(F.max(F.struct("c", (-F.col("e")).alias("m"))).alias("top")).select("tag", F.col("top.c").alias("peak"), (-F.col("top.m")).alias("at")).where(F.col("peak") > min_peak)
    after = stats.join(tops, "tag").withColumn("j", F.col("e") - F.col("at")).where(F.col("j").between(1, horizon))
    parts = after.groupBy("tag").agg(F.first("peak").alias("peak"), F.array_sort(F.collect_list(F.struct("j", F.log(F.col("c") / F.col("peak")).alias("r")))).alias("x"))
    top = F.aggregate("x", F.lit(0.0), lambda s, p: s + p["j"] * p["r"])
    low = F.aggregate("x", F.lit(0).cast("bigint"), lambda s, p: s + p["j"] * p["j"])
    return parts.select("tag", "peak", (-top / low).alias("decay"))


def damped_evaluations(sizes: DataFrame, decays: tuple[float, ...]) -> DataFrame:
    """(decay, e, n, distance, damping, damped, half_life): what is left of each evaluation's documents at the last evaluation."""
    last = sizes.agg(F.max("e").alias("last"))
    far = sizes.join(F.broadcast(last)).withColumn("distance", F.col("last") - F.col("e")).withColumn("decay", F.explode(F.array(*[F.lit(x) for x in decays])))
    damped = far.withColumn("damping", F.exp(-F.col("decay") * F.col("distance")))
    return damped.select("decay", "e", "n", "distance", "damping", (F.col("n") * F.col("damping")).alias("damped"), (F.log(F.lit(2.0)) / F.col("decay")).alias("half_life"))


def overturns(scored: DataFrame) -> DataFrame:
    """(e, t1, t2, error_ratio, log_ratio, linear_ratio): how many times as popular as the topic of the next greater error each topic must be to overtake it."""
    order = Window.partitionBy("e").orderBy(F.col("x").desc(), "t1", "t2")
    errs = scored.withColumn("x", F.round("err", 9)).where("x > 0")
    beside = errs.withColumn("error_ratio", F.lag("x").over(order) / F.col("x")).withColumn("p", F.lag("pop").over(order)).where("error_ratio is not null")
    return beside.select("e", "t1", "t2", "error_ratio", F.pow("p", -(1 - 1 / F.col("error_ratio"))).alias("log_ratio"), F.col("error_ratio").alias("linear_ratio"))


def planted_found(ranking: DataFrame, spec: DataFrame, k: int) -> DataFrame:
    """(t1, t2, onset, first_seen, delay, found): when each planted pair first shows among the first k from its onset on."""
    seen = spec.join(ranking.where(F.col("rank") <= k).select("e", "t1", "t2"), ["t1", "t2"], "left").where("e is null or e >= onset")
    first = seen.groupBy("t1", "t2", "onset").agg(F.min("e").alias("first_seen"))
    return spec.join(first, ["t1", "t2", "onset"], "left").select("t1", "t2", "onset", "first_seen", (F.col("first_seen") - F.col("onset")).alias("delay"), F.col("first_seen").isNotNull().alias("found"))


def ranking_diversity(ranking: DataFrame) -> DataFrame:
    """(e, topics, distinct_tags) of a ranking of pairs."""
    return ranking.select("e", "rank", F.explode(F.array("t1", "t2")).alias("tag")).groupBy("e").agg(F.count_distinct("rank").alias("topics"), F.count_distinct("tag").alias("distinct_tags"))


def stream_profile(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, docs, tags, tags_a_doc): what a window holds."""
    rows = assign_evaluations(tagged, cfg).withColumn("size", F.size(F.array_distinct(F.array_compact("tags"))))
    docs = rows.groupBy("e").agg(F.count("*").alias("docs"), (F.sum("size") / F.count("*")).alias("tags_a_doc"))
    tags = tag_stats(tagged, cfg).groupBy("e").agg(F.count("*").alias("tags"))
    return docs.join(tags, "e", "left").select("e", "docs", F.coalesce("tags", F.lit(0)).alias("tags"), "tags_a_doc")
