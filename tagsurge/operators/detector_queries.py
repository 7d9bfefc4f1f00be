"""Queries of the detector: its steps, variants and parameter sweeps."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.config import DECAY_MICROBLOG, DECAY_NEWS, DetectorConfig
from tagsurge.operators import oracle_text as sql
from tagsurge.operators.detect import detect_emergent, scored_pairs, sweep_seeds
from tagsurge.operators.history import densify_history, explain_topic
from tagsurge.operators.pairs import bucket_filtered_pairs, pair_stats, related_pairs, series_correlation
from tagsurge.operators.registry import register
from tagsurge.operators.seeds import choose_seeds, initial_pairs, seeds_all, with_change
from tagsurge.operators.windows import evaluation_calendar, qualify_tags, tag_stats, window_sizes, with_popularity
from tagsurge.sources.streams import conversations_stream, documents_stream, events_stream, orders_stream, pages_stream, user_day_stream

DAY = 86_400
EVENTS = DetectorConfig(window=DAY, min_docs=2, decay=DECAY_MICROBLOG)
ORDERS = DetectorConfig(window=30 * DAY, min_docs=3, decay=DECAY_NEWS)
DOCUMENTS = DetectorConfig(window=7200, min_docs=2, decay=DECAY_NEWS)
USER_DAYS = DetectorConfig(window=DAY, min_docs=1, decay=DECAY_MICROBLOG)
SLIDING = replace(EVENTS, slide=DAY // 4)
PAGES = DetectorConfig(window=1800, min_docs=1, decay=DECAY_NEWS)
CONVERSATIONS = DetectorConfig(window=12_000, min_docs=1, decay=DECAY_NEWS)
STREAM = {"events": (events_stream, EVENTS), "orders": (orders_stream, ORDERS), "documents": (documents_stream, DOCUMENTS), "user_days": (user_day_stream, USER_DAYS)}


def ranking_out(df: DataFrame) -> DataFrame:
    return df.select("e", "rank", "t1", "t2", "n12", F.round("corr", 9).alias("corr"), F.round("pred", 9).alias("pred"), F.round("score", 6).alias("score"))


def detector_query(name: str, stream: str, cfg: DetectorConfig) -> None:
    adapter = STREAM[stream][0]
    register(name, lambda s, d: ranking_out(detect_emergent(adapter(s, d), cfg)), f"{sql.detector(stream, cfg)} {sql.RANKING_OUT}")


# Windows and tag statistics.
for _name, _stream in (("events", "events"), ("orders", "orders")):
    _adapter, _cfg = STREAM[_stream]
    register(
        f"tag_stats_{_name}",
        lambda s, d, a=_adapter, c=_cfg: with_popularity(tag_stats(a(s, d), c), window_sizes(a(s, d), c)).select("e", "tag", "c", F.round("pop", 9).alias("pop")),
        f"WITH {sql.base(_stream, _cfg)} SELECT e, tag, c, round(c / CAST(n AS DOUBLE), 9) AS pop FROM stats JOIN sizes USING (e)",
    )
register("window_sizes_events", lambda s, d: window_sizes(events_stream(s, d), EVENTS), f"WITH {sql.base('events', EVENTS)} SELECT e, n FROM sizes")
register("calendar_events", lambda s, d: evaluation_calendar(window_sizes(events_stream(s, d), replace(EVENTS, window=3600))), f"WITH {sql.base('events', replace(EVENTS, window=3600))} SELECT e, n FROM cal")
register("tag_stats_sliding_panes", lambda s, d: tag_stats(events_stream(s, d), SLIDING), f"WITH {sql.base('events', SLIDING)} SELECT e, tag, c FROM stats")
register("qualified_tags_documents", lambda s, d: qualify_tags(tag_stats(documents_stream(s, d), DOCUMENTS), 2), f"WITH {sql.base('documents', DOCUMENTS)} SELECT e, tag, c FROM q")

for _name, _adapter, _cfg in (("pages", pages_stream, PAGES), ("conversations", conversations_stream, CONVERSATIONS)):
    register(f"tag_stats_{_name}", lambda s, d, a=_adapter, c=_cfg: tag_stats(a(s, d), c), f"WITH {sql.base(_name, _cfg)} SELECT e, tag, c FROM stats")
    register(f"psd_{_name}", lambda s, d, a=_adapter, c=_cfg: ranking_out(detect_emergent(a(s, d), c)), f"{sql.detector(_name, _cfg)} {sql.RANKING_OUT}")

# Seeds.
for _name, _cfg in {
    "popularity_count": replace(EVENTS, seed_count=10),
    "popularity_share": replace(EVENTS, seed_percent=20),
    "volatility": replace(EVENTS, seed_mode="volatility", seed_percent=20),
    "mix": replace(EVENTS, seed_mode="mix", seed_percent=20),
    "all": replace(EVENTS, seed_mode="all"),
}.items():

    def _seeds(s, d, cfg=_cfg):
        stats = tag_stats(events_stream(s, d), cfg)
        return choose_seeds(qualify_tags(stats, cfg.min_docs), cfg, stats, ranked=True).select("e", "tag", "c", F.col("seed_rank").cast("int").alias("seed_rank"), "is_seed")

    register(f"seeds_{_name}", _seeds, f"WITH {sql.base('events', _cfg)}, {sql.seeds(_cfg)} SELECT e, tag, c, CAST(seed_rank AS INTEGER) AS seed_rank, is_seed FROM seeds")
    if _name != "all":
        detector_query(f"psd_events_seeds_{_name}", "events", _cfg)


def _initial(s, d):
    cfg = replace(EVENTS, seed_percent=20)
    return initial_pairs(choose_seeds(qualify_tags(tag_stats(events_stream(s, d), cfg), cfg.min_docs), cfg))


register(
    "initial_pairs_events",
    _initial,
    f"""WITH {sql.base('events', EVENTS)}, {sql.seeds(replace(EVENTS, seed_percent=20))}
    SELECT t.e, t.n_tags, t.n_seeds, p.initial_pairs FROM (SELECT e, count(*) AS n_tags, count(*) FILTER (is_seed) AS n_seeds FROM seeds GROUP BY e) t
    JOIN (SELECT a.e, count(*) AS initial_pairs FROM seeds a JOIN seeds b ON a.e = b.e AND a.tag < b.tag AND (a.is_seed OR b.is_seed) GROUP BY a.e) p USING (e)""",
)

# Pairs and their correlation.
_PAIR_OUT = "SELECT e, t1, t2, n12, c1, c2, n FROM pairs"
for _name in ("events", "orders", "documents", "user_days"):
    _adapter, _cfg = STREAM[_name]
    register(f"related_pairs_{_name}", lambda s, d, a=_adapter, c=_cfg: pair_stats(a(s, d), c).select("e", "t1", "t2", "n12", "c1", "c2", "n"), f"WITH {sql.base(_name, _cfg)}, {sql.seeds(_cfg)}, {sql.pairs(_cfg)} {_PAIR_OUT}")
for _kind in ("product", "jaccard", "support"):
    _cfg = replace(EVENTS, corr_kind=_kind)
    register(
        f"correlation_{_kind}",
        lambda s, d, c=_cfg: pair_stats(events_stream(s, d), c).select("e", "t1", "t2", F.round("corr", 9).alias("corr"), F.round("pop", 9).alias("pop")),
        f"WITH {sql.base('events', _cfg)}, {sql.seeds(_cfg)}, {sql.pairs(_cfg)} SELECT e, t1, t2, round(corr, 9) AS corr, round(pop, 9) AS pop FROM pairs",
    )


def _bucketed(s, d):
    tagged = events_stream(s, d)
    return bucket_filtered_pairs(tagged, seeds_all(qualify_tags(tag_stats(tagged, EVENTS), EVENTS.min_docs)), EVENTS)


register("related_pairs_bucket_filter", _bucketed, f"WITH {sql.base('events', EVENTS)}, {sql.seeds(EVENTS)}, {sql.pairs(EVENTS)} SELECT e, t1, t2, n12, c1, c2 FROM pairs")


def _series(s, d):
    tagged = orders_stream(s, d)
    found = series_correlation(tag_stats(tagged, ORDERS), window_sizes(tagged, ORDERS), ORDERS.min_docs)
    return found.select("t1", "t2", F.round("corr", 6).alias("corr"), F.round("covar", 6).alias("covar"))


register(
    "series_correlation",
    _series,
    f"""WITH {sql.base('orders', ORDERS)}, chosen AS (SELECT DISTINCT tag FROM q),
    dense AS (SELECT cal.e, chosen.tag, CAST(coalesce(c, 0) AS DOUBLE) AS x FROM chosen CROSS JOIN cal LEFT JOIN stats USING (e, tag)),
    met AS (SELECT DISTINCT a.tag AS t1, b.tag AS t2 FROM stats a JOIN stats b ON a.e = b.e AND a.tag < b.tag WHERE a.tag IN (FROM chosen) AND b.tag IN (FROM chosen))
    SELECT t1, t2, round(CASE WHEN isfinite(c) THEN c END, 6) AS corr, round(covar, 6) AS covar FROM (
    SELECT a.tag AS t1, b.tag AS t2, corr(a.x, b.x) AS c, covar_pop(a.x, b.x) AS covar FROM dense a JOIN dense b USING (e) JOIN met ON t1 = a.tag AND t2 = b.tag GROUP BY ALL)""",
)

# Forecast, error, score: one column each over the stored pairs of events.
_VARIANTS = {
    "forecast_stored": (EVENTS, "pred"),
    "forecast_zero_start": (replace(EVENTS, start="zero"), "pred"),
    "forecast_carried": (replace(EVENTS, history_mode="carried"), "pred"),
    "error_absolute": (replace(EVENTS, error_kind="absolute"), "err"),
    "error_relative": (EVENTS, "err"),
    "raw_score_log": (EVENTS, "raw"),
    "raw_score_linear": (replace(EVENTS, pop_kind="linear"), "raw"),
    "raw_score_none": (replace(EVENTS, pop_kind="none"), "raw"),
    "smooth_on": (EVENTS, "score"),
    "smooth_off": (replace(EVENTS, smooth="off"), "score"),
    "smooth_literal": (replace(EVENTS, smooth="literal"), "score"),
    "history_replay": (replace(EVENTS, history_mode="replay"), "score"),
    "history_single_forecast": (replace(EVENTS, history_mode="single_forecast"), "score"),
}
for _name, (_cfg, _column) in _VARIANTS.items():
    register(
        _name,
        lambda s, d, c=_cfg, x=_column: scored_pairs(events_stream(s, d), c).select("e", "t1", "t2", F.round(x, 6).alias(x)),
        f"WITH {sql.base('events', _cfg)}, {sql.seeds(_cfg)}, {sql.pairs(_cfg)}, {sql.history(_cfg)} SELECT e, t1, t2, round({_column}, 6) AS {_column} FROM scored",
    )


def _dense(s, d):
    tagged = events_stream(s, d)
    rows = densify_history(pair_stats(tagged, EVENTS), evaluation_calendar(window_sizes(tagged, EVENTS)), EVENTS.rho)
    return rows.select("e", "t1", "t2", F.col("n12").cast("bigint").alias("n12"), "last_found")


register("pair_history_dense", _dense, f"WITH {sql.base('events', EVENTS)}, {sql.seeds(EVENTS)}, {sql.pairs(EVENTS)}, {sql.history(EVENTS)} SELECT e, t1, t2, n12, last_found FROM scored")

# Whole rankings: seed shares, history lengths, damping, windows.
for _name, (_adapter, _cfg) in STREAM.items():
    if _name == "user_days":
        detector_query("psd_user_days", _name, _cfg)
        continue
    for _p in (10, 20, 40, 70, 100):
        detector_query(f"psd_{_name}_seed{_p}", _name, replace(_cfg, seed_percent=_p))
for _rho in (1, 2, 8):
    detector_query(f"psd_events_rho{_rho}", "events", replace(EVENTS, rho=_rho))
detector_query("psd_events_rho4", "events", EVENTS)
for _rho in (2, 4):
    detector_query(f"psd_orders_rho{_rho}", "orders", replace(ORDERS, rho=_rho))
detector_query("psd_events_decay_news", "events", replace(EVENTS, decay=DECAY_NEWS))
detector_query("psd_events_decay_microblog", "events", EVENTS)
for _hours in (6, 12, 24):
    detector_query(f"psd_events_w{_hours}h", "events", replace(EVENTS, window=_hours * 3600, min_docs=1 if _hours < 24 else 2))
detector_query("psd_events_w24h_slide6h", "events", SLIDING)
detector_query("rank_jaccard_only", "events", replace(EVENTS, corr_kind="jaccard"))
detector_query("rank_support_only", "events", replace(EVENTS, corr_kind="support"))


def _sweep(s, d):
    return sweep_seeds(orders_stream(s, d), ORDERS, [10, 40, 100]).select(F.col("percent").cast("int").alias("percent"), "e", "rank", "t1", "t2", F.round("score", 6).alias("score"))


def _sweep_sql() -> str:
    parts = []
    for p in (10, 40, 100):
        parts.append(f"SELECT {p} AS percent, * FROM ({sql.detector('orders', replace(ORDERS, seed_percent=p))} SELECT e, CAST(rank AS INTEGER) AS rank, t1, t2, round(score, 6) AS score FROM ranked)")
    return " UNION ALL ".join(parts)


register("psd_orders_sweep", _sweep, _sweep_sql())


def _explain(s, d):
    scored = scored_pairs(events_stream(s, d), EVENTS)
    rows = explain_topic(scored, "band0", "click", EVENTS)
    return rows.select("e", F.round("raw", 6).alias("raw"), F.round("score", 6).alias("score"), F.array_join(F.transform("trace", lambda x: F.round(x * 1_000_000).cast("bigint").cast("string")), ",").alias("trace"), F.col("winner").cast("int").alias("winner"))


_DAMP = EVENTS.damping()
register(
    "explain_topic",
    _explain,
    f"""WITH {sql.base('events', EVENTS)}, {sql.seeds(EVENTS)}, {sql.pairs(EVENTS)}, {sql.history(EVENTS)},
    lagged AS (SELECT e, raw, score, [{', '.join(f"round({f'coalesce(lag(raw, {k}) OVER (PARTITION BY t1, t2 ORDER BY e), 0)' if k else 'raw'} * {_DAMP[k]!r}::DOUBLE, 6)" for k in range(5))}] AS tr, t1, t2
        FROM (SELECT r.*, s.score FROM rawed r LEFT JOIN scored s USING (e, t1, t2)) WHERE t1 = 'band0' AND t2 = 'click')
    SELECT e, round(raw, 6) AS raw, round(score, 6) AS score, array_to_string(list_transform(tr, lambda x: CAST(CAST(round(x * 1000000) AS BIGINT) AS VARCHAR)), ',') AS trace,
        CAST(list_position(tr, list_max(tr)) - 1 AS INTEGER) AS winner FROM lagged WHERE score IS NOT NULL""",
)
