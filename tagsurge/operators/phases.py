"""Evaluation phases one at a time, as a live system runs them, and the time each takes.

A phase has the documents of its window, whose tags were put on before, and what earlier phases
stored: the pairs (of the baseline, the tags) found in the windows before. It counts the window,
finds seeds and related pairs, scores them with what is stored, ranks, and merges topics about the
same documents. Tagging is not part of it, merging is.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.operators.burst import bursty_graph, bursty_tags, event_popularity, group_bursty, rank_events, score_events
from tagsurge.operators.detect import top_topics
from tagsurge.operators.history import densify_history, score_history
from tagsurge.operators.pairs import measured, related_pairs
from tagsurge.operators.seeds import choose_seeds
from tagsurge.operators.topics import diversify
from tagsurge.operators.windows import assign_evaluations, evaluation_calendar, qualify_tags, tag_stats, window_sizes
from tagsurge.plans.stored import stored

LOG_SCHEMA = "variant string, rho int, e bigint, n_tags bigint, n_docs bigint, seconds double"


def flat(cfg: DetectorConfig) -> DetectorConfig:
    """Settings under which documents that were dealt to evaluations fall into one window each."""
    return replace(cfg, window=cfg.step, slide=None)


def dealt(tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """Documents stored by the evaluations they are active in, with a time inside the evaluation's step: (doc, ts, tags, e)."""
    rows = assign_evaluations(tagged, cfg)
    return in_order(rows.select("doc", F.timestamp_seconds(F.col("e") * cfg.step).alias("ts"), "tags", "e"), "dealt")


def in_order(rows: DataFrame, label: str) -> DataFrame:
    """``rows`` stored with each window in one file, in the order of e: as few files as partitions, and a window is found by the statistics of row groups."""
    return stored(rows.repartition("e").sortWithinPartitions("e"), label)


def detector_phase(window: DataFrame, past: DataFrame, calendar: DataFrame, e: int, cfg: DetectorConfig) -> DataFrame:
    """The merged ranking of evaluation e. ``past``: pairs (e, t1, t2, n12, corr, pop) found in the 2 * rho evaluations before it."""
    sizes, stats = window_sizes(window, cfg), tag_stats(window, cfg)
    found = measured(related_pairs(window, choose_seeds(qualify_tags(stats, cfg.min_docs), cfg, stats), cfg), sizes, cfg)
    columns = ("e", "t1", "t2", "n12", "corr", "pop")
    known = past.where(F.col("e").between(e - 2 * cfg.rho, e - 1)).select(*columns).unionAll(found.select(*columns))
    scored = score_history(densify_history(known, calendar.where(F.col("e").between(e - 2 * cfg.rho, e)), cfg.rho), cfg)
    # k rows, which merging reads several times.
    ranking = stored(top_topics(scored.where(F.col("e") == e), cfg.k), "ranking")
    return diversify(ranking, window, cfg)


def baseline_phase(window: DataFrame, past: DataFrame, calendar: DataFrame, e: int, cfg: DetectorConfig) -> DataFrame:
    """The baseline's ranking of evaluation e. ``past``: tags (e, tag, c) of the rho evaluations before it."""
    known = past.where(F.col("e").between(e - cfg.rho, e - 1)).select("e", "tag", "c").unionAll(tag_stats(window, cfg).select("e", "tag", "c"))
    sizes = calendar.where(F.col("e").between(e - cfg.rho, e))
    bursty = stored(bursty_tags(known, sizes, cfg).where(F.col("e") == e), "bursty")
    groups = stored(group_bursty(bursty_graph(window, bursty, cfg), bursty), "groups")
    return rank_events(score_events(groups, bursty, event_popularity(groups, window, cfg)), cfg.k)


@dataclass
class Phases:
    """All evaluations of a stream, ready to be run one by one."""

    tagged: DataFrame
    cfg: DetectorConfig

    def __post_init__(self):
        if self.cfg.seed_mode not in ("popularity", "all"):
            raise ValueError("phases take seeds by popularity: others need the counts of the window before")
        self.docs, self.flat = dealt(self.tagged, self.cfg), flat(self.cfg)
        self.calendar = stored(evaluation_calendar(window_sizes(self.docs, self.flat)), "calendar")
        self.stats = in_order(tag_stats(self.docs, self.flat), "tags")
        counted = qualify_tags(self.stats, self.cfg.min_docs).groupBy("e").agg(F.count("*").alias("n_tags"))
        self.sizes = {r["e"]: (r["n_tags"], r["n"]) for r in self.calendar.where("n > 0").join(counted, "e").collect()}
        self._pairs: dict[tuple[int, int, int], DataFrame] = {}

    def window(self, e: int) -> DataFrame:
        return self.docs.where(F.col("e") == e).drop("e")

    def run(self, e: int, percent: int | None, rho: int) -> DataFrame:
        """The phase of evaluation e: of the detector with a share of seeds, of the baseline where percent is None."""
        cfg = replace(self.flat, rho=rho)
        if percent is None:
            return baseline_phase(self.window(e), self.stats, self.calendar, e, cfg)
        cfg = replace(cfg, seed_percent=percent)
        if (e, percent, rho) not in self._pairs:
            self.prepare([e], [percent], rho)
        return detector_phase(self.window(e), self._pairs[e, percent, rho], self.calendar, e, cfg)

    def prepare(self, evaluations: list[int], percents: list[int], *rhos: int) -> None:
        """Store the pairs that the phases of the evaluations read: those of the 2 * rho evaluations before each, with all
        shares of seeds from one pass. A pair is in a share where the better of its tags' seed ranks is. Other windows' pairs are never read."""
        cfg, reach = self.flat, 2 * max(rhos)
        before = F.lit(False)
        for e in evaluations:
            before = before | F.col("e").between(e - reach, e - 1)
        docs, each = self.docs.where(before), Window.partitionBy("e")
        qualified = qualify_tags(self.stats.where(before), cfg.min_docs)
        ranked = qualified.withColumn("seed_rank", F.row_number().over(each.orderBy(F.col("c").desc(), "tag"))).withColumn("total", F.count("*").over(each))
        pairs = measured(related_pairs(docs, qualified.withColumn("is_seed", F.lit(True)), cfg), self.calendar, cfg)
        r1, r2 = (ranked.select("e", F.col("tag").alias(f"t{k}"), F.col("seed_rank").alias(f"r{k}"), "total") for k in "12")
        placed = pairs.join(r1, ["e", "t1"]).join(r2.drop("total"), ["e", "t2"])
        shares = placed.withColumn("percent", F.explode(F.lit(percents)))
        if cfg.seed_mode != "all":
            bound = F.floor((F.col("total") * F.col("percent") + 99) / 100) if cfg.seed_count is None else F.lit(cfg.seed_count)
            shares = shares.where(F.least("r1", "r2") <= bound)
        held = stored(shares.select("percent", "e", "t1", "t2", "n12", "corr", "pop").repartition("percent"), "pairs", "percent")
        self._pairs |= {(e, p, rho): held.where(F.col("percent") == p) for e in evaluations for p in percents for rho in rhos}

    def spread(self, n: int, after: int) -> list[int]:
        """n evaluations, from few to many tags, none among the first ``after``."""
        later = sorted(self.sizes)[after:] or sorted(self.sizes)
        by_size = sorted(later, key=lambda e: (self.sizes[e], e))
        return sorted({by_size[k * (len(by_size) - 1) // max(1, n - 1)] for k in range(n)}) if by_size else []

    def timed(self, percents: tuple[int | None, ...], rhos: tuple[int, ...], evaluations: int) -> Iterator[tuple]:
        """Rows of LOG_SCHEMA, each a phase run by itself; one phase of the detector and one of the baseline run untimed before their first."""
        chosen = self.spread(evaluations, max(rhos))
        if chosen and any(p is not None for p in percents):
            self.prepare(chosen, [p for p in percents if p is not None], *rhos)
        warm = set()
        for percent in percents:
            for rho in rhos:
                first = chosen[:1] if (percent is None) not in warm else []
                warm.add(percent is None)
                for k, e in enumerate(first + chosen):
                    began = time.perf_counter()
                    self.run(e, percent, rho).write.format("noop").mode("overwrite").save()
                    took = time.perf_counter() - began
                    if k >= len(first):
                        yield ("bg" if percent is None else f"psd{percent}", rho, e, *self.sizes[e], took)


def run_log(tagged: DataFrame, cfg: DetectorConfig, percents: tuple[int | None, ...] = (10, 20, 40, 70, 100, None), rhos: tuple[int, ...] = (2, 4), evaluations: int = 3) -> DataFrame:
    """(variant, rho, e, n_tags, n_docs, seconds): what single phases took."""
    return tagged.sparkSession.createDataFrame(list(Phases(tagged, cfg).timed(percents, rhos, evaluations)), LOG_SCHEMA)
