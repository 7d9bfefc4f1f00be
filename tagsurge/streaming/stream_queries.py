"""Streams run to the end of a table, beside SQL of their batch twins on closed windows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagsurge.operators import oracle_text as sql
from tagsurge.operators.burst_queries import _RUN, _gazetteer
from tagsurge.operators.detect import detect_emergent
from tagsurge.operators.detector_queries import EVENTS, SLIDING, ranking_out
from tagsurge.operators.registry import register
from tagsurge.plans.stored import shared_folder, stored
from tagsurge.sources.streams import event_tags, events_stream, load, minutes_after_origin
from tagsurge.streaming.live import current_tags, join_judgements, replay, run_live, stream_entities, to_memory

RANKING_SCHEMA = "rank int, t1 string, t2 string, n12 bigint, corr double, pred double, score double, e bigint"


def _folder(s: SparkSession) -> str:
    return f"{shared_folder(s)}/tagsurge/stream-{uuid.uuid4().hex}"


def streamed(s: SparkSession, d: str, table: str) -> DataFrame:
    """A table as a stream. Its files have no order in time, so all are one batch: none of their rows is late."""
    kept = stored(load(s, d, table), f"feed-{table}")
    return replay(s, kept._stored_path, kept.schema, files_a_batch=1 << 30)


def replayed_events(s: SparkSession, d: str) -> DataFrame:
    rows = streamed(s, d, "events")
    return rows.select(F.col("event_id").alias("doc"), F.col("ts").cast("timestamp").alias("ts"), F.array_compact(F.array(*event_tags())).alias("tags"))


def written(rows: DataFrame, folder: str) -> DataFrame:
    """A stream run over what its source has now, appended to Parquet files and read back."""
    writer = rows.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/checkpoint")
    writer.outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return rows.sparkSession.read.schema(rows.schema).parquet(f"{folder}/rows")


def _live(cfg):
    def run(s, d):
        folder = _folder(s)
        run_live(replayed_events(s, d), cfg, folder, f"{folder}/checkpoint").awaitTermination()
        return ranking_out(s.read.schema(RANKING_SCHEMA).parquet(f"{folder}/rankings"))

    return run


for _name, _cfg in (("events", EVENTS), ("events_w24h_slide6h", SLIDING)):
    register(f"stream_psd_{_name}", _live(_cfg), f"{sql.detector('events', _cfg)} {sql.RANKING_OUT} WHERE e < (SELECT max(sec) // {_cfg.step} FROM docs)")


def _complete(s, d):
    name = f"tagsurge_current_{uuid.uuid4().hex}"
    to_memory(current_tags(replayed_events(s, d), EVENTS), name, "complete").awaitTermination()
    return s.table(name)


register("stream_tag_stats_complete", _complete, f"WITH {sql.base('events', EVENTS)} SELECT e, tag, c FROM stats")


def _entities(s, d):
    docs = streamed(s, d, "documents").select(F.col("doc_id").alias("doc"), minutes_after_origin(F.col("doc_id")).alias("ts"), "text")
    return written(stream_entities(docs, _gazetteer(s, d), 3), _folder(s)).select("doc", "tag")


register(
    "stream_entities_documents",
    _entities,
    rf"""WITH bw AS (SELECT list_filter(string_split_regex(lower(text), '[ \t\n\r]+'), lambda x: x <> '') AS w FROM benchmark),
    gaz AS (SELECT DISTINCT unnest({_RUN.format(n=3)}) AS phrase FROM bw UNION SELECT lower(p_name) FROM part),
    dw AS (SELECT doc_id AS doc, list_filter(string_split_regex(lower(text), '[ \t\n\r]+'), lambda x: x <> '') AS w FROM documents WHERE text IS NOT NULL),
    runs AS (SELECT DISTINCT doc, unnest(list_concat({_RUN.format(n=1)}, {_RUN.format(n=2)}, {_RUN.format(n=3)})) AS phrase FROM dw)
    SELECT doc, phrase AS tag FROM runs JOIN gaz USING (phrase)""",
)


def _judged(s, d):
    """Rankings and made-up judgements that come ``rank * 400`` seconds after their window closed, of which an hour's worth count."""
    closes = F.timestamp_seconds((F.col("e") + 1) * EVENTS.step)
    ranking = stored(detect_emergent(events_stream(s, d), EVENTS).select("e", "rank", "t1", "t2", closes.alias("closes")), "rankings")
    at = F.timestamp_seconds(F.unix_seconds("closes") + F.col("rank") * 400)
    marks = stored(ranking.select(F.lit("j").alias("judge"), "e", "rank", (F.col("rank") % 2).cast("int").alias("relevant"), at.alias("at")), "judgements")
    streams = [s.readStream.schema(x.schema).parquet(x._stored_path) for x in (ranking, marks)]
    return written(join_judgements(*streams, within="1 HOUR"), _folder(s)).select("judge", "e", "rank", "relevant", "t1", "t2")


register("stream_judgements", _judged, f"{sql.detector('events', EVENTS)} SELECT 'j' AS judge, e, CAST(rank AS INTEGER) AS rank, CAST(rank % 2 AS INTEGER) AS relevant, t1, t2 FROM ranked WHERE rank * 400 <= 3600")
