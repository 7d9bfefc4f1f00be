"""The detector on a stream: one aggregation that releases windows whole, and their evaluation.

Documents, tags and pairs of a window are counted by one append-mode aggregation keyed by (window,
kind, key), so all counts of a window leave the state together when the watermark passes its end:
that is an evaluation point. Each released batch is then scored against stored statistics of the
windows before it; statistics are written per window, so a batch that is run again after a failure
overwrites its own rows and no others.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from tagsurge.config import DetectorConfig
from tagsurge.operators.detect import top_topics
from tagsurge.operators.history import densify_history, score_history
from tagsurge.operators.pairs import measured
from tagsurge.operators.seeds import choose_seeds
from tagsurge.operators.tagging import bounded_broadcast, phrases
from tagsurge.operators.windows import evaluation_calendar, qualify_tags
from tagsurge.sources.files import changed_topics

EVENT_SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def replay(spark: SparkSession, path: str, schema: str | StructType, files_a_batch: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream, oldest file first; files must have increasing times."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def window_counts(tagged: DataFrame, cfg: DetectorConfig, delay: str = "0 seconds", dedupe: bool = True) -> DataFrame:
    """(start, kind, t1, t2, n) of closed windows: kind d counts documents, t tags, p pairs of tags.

    Late documents past the watermark are dropped and counted in the query's progress. Pairs are
    made before it is known which tags qualify; for documents of many tags stage them by window and
    run the batch detector on closed windows instead.
    """
    rows = tagged.withWatermark("ts", delay)
    if dedupe:
        rows = rows.dropDuplicatesWithinWatermark(["doc"])
    tags = F.array_sort(F.array_distinct(F.array_compact("tags")))
    none = F.lit(None).cast("string")
    one = F.array(F.struct(F.lit("d").alias("kind"), none.alias("t1"), none.alias("t2")))
    single = F.transform("tags", lambda t: F.struct(F.lit("t").alias("kind"), t.alias("t1"), none.alias("t2")))
    pair = F.flatten(F.transform("tags", lambda x, i: F.transform(F.slice("tags", i + 2, F.size("tags")), lambda y: F.struct(F.lit("p").alias("kind"), x.alias("t1"), y.alias("t2")))))
    spread = rows.withColumn("tags", tags).select("ts", F.explode(F.concat(one, single, pair)).alias("x"))
    window = F.window("ts", f"{cfg.window} seconds", f"{cfg.step} seconds")
    return spread.groupBy(window.alias("w"), "x.kind", "x.t1", "x.t2").agg(F.count("*").alias("n")).select(F.col("w.end").alias("closes"), "kind", "t1", "t2", "n")


def with_evaluation(counts: DataFrame, cfg: DetectorConfig) -> DataFrame:
    return counts.withColumn("e", (F.floor(F.unix_seconds("closes") / cfg.step) - 1).cast("bigint")).drop("closes")


def rank_counts(counts: DataFrame, cfg: DetectorConfig) -> DataFrame:
    """(e, rank, t1, t2, n12, corr, pred, score) from window counts (e, kind, t1, t2, n)."""
    sizes = counts.where("kind = 'd'").select("e", "n")
    stats = counts.where("kind = 't'").select("e", F.col("t1").alias("tag"), F.col("n").alias("c"))
    seeds = choose_seeds(qualify_tags(stats, cfg.min_docs), cfg, stats)
    one, two = (seeds.select("e", F.col("tag").alias(f"t{k}"), F.col("c").alias(f"c{k}"), F.col("is_seed").alias(f"s{k}")) for k in "12")
    met = counts.where("kind = 'p'").where(F.col("n") > cfg.min_docs).select("e", "t1", "t2", F.col("n").alias("n12"))
    pairs = met.join(one, ["e", "t1"]).join(two, ["e", "t2"]).where("s1 or s2").select("e", "t1", "t2", "n12", "c1", "c2")
    scored = score_history(densify_history(measured(pairs, sizes, cfg), evaluation_calendar(sizes), cfg.rho), cfg)
    return top_topics(scored, cfg.k).select("e", "rank", "t1", "t2", "n12", "corr", "pred", "score")


class Evaluator:
    """foreachBatch target: keeps window counts and rankings as Parquet folders partitioned by evaluation.

    A release is scored over itself and the 2 * rho evaluations before it, all that a score can
    depend on. ``on_change`` gets (appeared, vanished) topics against the ranking before, for pushing, once for each evaluation
    that the release closes, in order; an evaluation without documents has an empty ranking.
    """

    def __init__(self, cfg: DetectorConfig, folder: str, on_change: Callable[[int, DataFrame, DataFrame], None] | None = None):
        if cfg.history_mode == "carried":
            raise ValueError("a carried forecast depends on all values of a pair: live evaluation keeps 2 * rho evaluations")
        self.cfg, self.folder, self.on_change = cfg, folder, on_change

    def _write(self, rows: DataFrame, name: str) -> None:
        rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("e").parquet(f"{self.folder}/{name}")

    def __call__(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        rows = with_evaluation(batch, self.cfg).persist()
        try:
            span = rows.agg(F.min("e").alias("lo"), F.max("e").alias("hi")).first()
            if span.lo is None:
                return
            self._write(rows, "counts")
            reach = spark.read.schema("kind string, t1 string, t2 string, n bigint, e bigint").parquet(f"{self.folder}/counts")
            ranked = rank_counts(reach.where(F.col("e").between(span.lo - 2 * self.cfg.rho, span.hi)), self.cfg)
            self._write(ranked.where(F.col("e") >= span.lo), "rankings")
            if self.on_change:
                done = spark.read.schema("rank int, t1 string, t2 string, n12 bigint, corr double, pred double, score double, e bigint").parquet(f"{self.folder}/rankings")
                # Evaluations between the last release and this one had no documents: what was ranked before them went then.
                last = done.where(F.col("e") < span.lo).agg(F.max("e")).first()[0]
                for e in range(span.lo if last is None else last + 1, span.hi + 1):
                    now, old = (done.where(F.col("e") == x).select("t1", "t2") for x in (e, e - 1))
                    self.on_change(e, *changed_topics(now, old))
        finally:
            rows.unpersist()


def run_live(tagged: DataFrame, cfg: DetectorConfig, folder: str, checkpoint: str, delay: str = "0 seconds", available_now: bool = True, every: str = "1 hour", on_change=None):
    """Start the query. It goes on from its checkpoint after a restart."""
    writer = window_counts(tagged, cfg, delay).writeStream.outputMode("append").foreachBatch(Evaluator(cfg, folder, on_change)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer.trigger(processingTime=every)).start()


def late_rows(query) -> int:
    """Rows that a query's stateful steps have dropped as later than the watermark, over its kept progress."""
    return sum(int(step["numRowsDroppedByWatermark"]) for progress in query.recentProgress for step in progress["stateOperators"])


def current_tags(tagged: DataFrame, cfg: DetectorConfig, delay: str = "0 seconds") -> DataFrame:
    """(e, tag, c) of windows that are still open too, for update or complete output: what a dashboard shows before an evaluation."""
    rows = tagged.withWatermark("ts", delay).select("ts", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag"))
    counts = rows.groupBy(F.window("ts", f"{cfg.window} seconds", f"{cfg.step} seconds").alias("w"), "tag").agg(F.count("*").alias("c"))
    return counts.select((F.floor(F.unix_seconds("w.end") / cfg.step) - 1).cast("bigint").alias("e"), "tag", "c")


def to_memory(rows: DataFrame, name: str, mode: str, checkpoint: str | None = None):
    """Run a stream over what its source has now into an in-memory table, for tests and consoles."""
    writer = rows.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).start()


def stream_entities(docs: DataFrame, gazetteer: DataFrame, max_len: int = 4, key: str = "doc", text: str = "text") -> DataFrame:
    """(key, ts, tag): phrases of streamed texts that a static gazetteer (phrase) has. A stream-static join by equality: no state,
    and a broadcast of the gazetteer where its measured size allows."""
    found = docs.select(F.col(key).alias("doc"), "ts", F.explode(phrases(F.col(text), max_len)).alias("tag"))
    known = bounded_broadcast(gazetteer.select(F.col("phrase").alias("tag")).distinct(), "tag")
    return found.join(known, "tag").select("doc", "ts", "tag")


def stream_unblocked(tagged: DataFrame, blocked: DataFrame) -> DataFrame:
    """(doc, ts, tag) of a stream without the tags of a static block list (tag)."""
    each = tagged.select("doc", "ts", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag"))
    return each.join(bounded_broadcast(blocked.select("tag").distinct(), "tag"), "tag", "left_anti")


def join_judgements(rankings: DataFrame, judgements: DataFrame, within: str = "1 hour", delay: str = "10 minutes") -> DataFrame:
    """Judgements (judge, e, rank, relevant, at) with the topics they are about (e, rank, t1, t2, closes): two streams, joined
    by evaluation and rank where the judgement came within that time after the window closed. Both sides' state ends with the watermark."""
    topics = rankings.withWatermark("closes", delay).select(F.col("e").alias("_e"), F.col("rank").alias("_rank"), "t1", "t2", "closes")
    marks = judgements.withWatermark("at", delay)
    timely = (F.col("at") >= F.col("closes")) & (F.col("at") <= F.col("closes") + F.expr(f"INTERVAL {within}"))
    return marks.join(topics, (F.col("e") == F.col("_e")) & (F.col("rank") == F.col("_rank")) & timely).select("judge", "e", "rank", "relevant", "t1", "t2", "at", "closes")


def tag_histories(tagged: DataFrame, cfg: DetectorConfig, delay: str = "0 seconds") -> DataFrame:
    """The baseline's burst scores on a stream: (tag, e, freq, pred, burstiness) of each closed window.

    The last values of a tag are kept in keyed state. A timer at the end of the last window that could still
    use them drops the state, so it holds the tags of the last rho evaluations and no others. Needs the RocksDB state store.
    """
    from pyspark.sql.streaming import StatefulProcessor

    from tagsurge.plans.workers import let_workers_import

    let_workers_import(tagged.sparkSession)
    rho, weights, least, step = cfg.rho, cfg.weights(), cfg.min_docs, cfg.step
    columns = ["tag", "e", "freq", "pred", "burstiness"]

    class History(StatefulProcessor):
        def init(self, handle):
            self.handle = handle
            self.seen = handle.getValueState("seen", "es array<bigint>, freqs array<double>")

        def handleInputRows(self, key, rows, timerValues) -> Iterator:
            import pandas as pd

            state = self.seen.get() if self.seen.exists() else ([], [])
            past = dict(zip(state[0], state[1], strict=True))
            out = []
            fresh = sorted((int(e), float(n)) for part in rows for e, n in zip(part["e"], part["n"], strict=True))
            for e, n in fresh:
                if n <= least:
                    continue
                pred = sum(past.get(e - j, 0.0) * w for j, w in enumerate(weights, 1))
                past[e] = n
                past = {k: v for k, v in past.items() if k > e - rho}
                if n > pred:
                    out.append((key[0], e, n, pred, (n - pred) / n))
            if past:
                self.seen.update((list(past), list(past.values())))
                # Window e + rho is the last that this tag's newest value is a past of; it ends a step later.
                self.handle.registerTimer((max(past) + rho + 1) * step * 1000)
            yield pd.DataFrame(out, columns=columns)

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator:
            import pandas as pd

            if self.seen.exists() and (max(self.seen.get()[0]) + rho + 1) * step * 1000 <= expiredTimerInfo.getExpiryTimeInMs():
                self.seen.clear()
            yield pd.DataFrame([], columns=columns)

        def close(self):
            pass

    rows = tagged.withWatermark("ts", delay).select("ts", F.explode(F.array_distinct(F.array_compact("tags"))).alias("tag"))
    counts = rows.groupBy(F.window("ts", f"{cfg.window} seconds", f"{cfg.step} seconds").alias("w"), "tag").agg(F.count("*").alias("n"))
    closed = counts.select("tag", "n", (F.floor(F.unix_seconds("w.end") / cfg.step) - 1).cast("bigint").alias("e"), "w")
    return closed.groupBy("tag").transformWithStateInPandas(History(), "tag string, e bigint, freq double, pred double, burstiness double", "append", "eventTime")
