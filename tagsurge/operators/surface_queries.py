"""The relational operators around the method, each in a small query a user of it needs."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tagsurge.functions.sqlsurface import detect_sql, forecast_udf
from tagsurge.operators import oracle_text as sql
from tagsurge.operators.detector_queries import DAY, EVENTS
from tagsurge.operators.registry import register
from tagsurge.operators.seeds import choose_seeds
from tagsurge.operators.history import densify_history, score_history
from tagsurge.operators.windows import evaluation_calendar, sample_strata, sample_stream, tag_stats, window_sizes
from tagsurge.operators.pairs import pair_stats, qualify_tags
from tagsurge.operators.detect import detect_emergent
from tagsurge.plans.workers import let_workers_import
from tagsurge.sources.streams import documents_stream, event_tags, events_stream, load

_BASE = f"WITH {sql.base('events', EVENTS)}"
_PAIRS = f"{_BASE}, {sql.seeds(EVENTS)}, {sql.pairs(EVENTS)}"
_DETECT = sql.detector("events", EVENTS)
_E = f"CAST(floor(epoch(ts)) AS BIGINT) // {DAY}"


def day(c="ts"):
    return F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / DAY)


def stats(s, d):
    return tag_stats(events_stream(s, d), EVENTS)


def pairs(s, d):
    return pair_stats(events_stream(s, d), EVENTS)


def ranking(s, d):
    return detect_emergent(events_stream(s, d), EVENTS)


register("op_scan_pruned", lambda s, d: load(s, d, "events").where("user_id = 3").select("event_id", "event_type"), "SELECT event_id, event_type FROM events WHERE user_id = 3")
register("op_project_nested", lambda s, d: load(s, d, "events").select("event_id", F.from_json("props", "k int").getField("k").alias("k"), F.upper("event_type").alias("kind")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, upper(event_type) AS kind FROM events")
register("op_filter_membership", lambda s, d: events_stream(s, d).where(F.array_contains("tags", "click") & F.exists("tags", lambda t: t.startswith("band1"))).select("doc"), "SELECT event_id AS doc FROM events WHERE event_type = 'click' AND starts_with('band' || CAST(CAST(floor(value / 10) AS BIGINT) AS VARCHAR), 'band1')")
register("op_join_inner_broadcast", lambda s, d: stats(s, d).join(choose_seeds(qualify_tags(stats(s, d), 2), EVENTS).select("e", "tag", "is_seed"), ["e", "tag"]).select("e", "tag", "c"), f"{_BASE} SELECT e, tag, c FROM q")
register("op_join_sort_merge", lambda s, d: pairs(s, d).select("e", "t1", "t2").hint("merge").join(stats(s, d).select("e", F.col("tag").alias("t1"), "c").hint("merge"), ["e", "t1"]), f"{_PAIRS} SELECT pairs.e, t1, t2, c FROM pairs JOIN stats ON stats.e = pairs.e AND tag = t1")
register("op_join_left_outer", lambda s, d: stats(s, d).join(stats(s, d).select((F.col("e") + 1).alias("e"), "tag", F.col("c").alias("before")), ["e", "tag"], "left").select("e", "tag", "c", F.coalesce("before", F.lit(0)).alias("before")), f"{_BASE} SELECT a.e, a.tag, a.c, coalesce(b.c, 0) AS before FROM stats a LEFT JOIN stats b ON a.tag = b.tag AND b.e = a.e - 1")
register("op_join_left_semi", lambda s, d: events_stream(s, d).withColumn("e", day()).join(ranking(s, d).where("rank = 1").select("e"), "e", "left_semi").groupBy("e").agg(F.count("*").alias("n")), f"{_DETECT} SELECT e, n FROM sizes WHERE e IN (SELECT e FROM ranked WHERE rank = 1)")
register("op_join_left_anti", lambda s, d: pairs(s, d).select("e", "t1", "t2").join(pairs(s, d).select((F.col("e") + 1).alias("e"), "t1", "t2"), ["e", "t1", "t2"], "left_anti"), f"{_PAIRS} SELECT e, t1, t2 FROM pairs a WHERE NOT EXISTS (SELECT 1 FROM pairs b WHERE b.e = a.e - 1 AND b.t1 = a.t1 AND b.t2 = a.t2)")
register("op_join_full_outer", lambda s, d: pairs(s, d).select("e", "t1", "t2", F.lit(1).alias("new")).join(pairs(s, d).select((F.col("e") + 1).alias("e"), "t1", "t2", F.lit(1).alias("old")), ["e", "t1", "t2"], "full").na.fill(0), f"{_PAIRS} SELECT coalesce(a.e, b.e + 1) AS e, coalesce(a.t1, b.t1) AS t1, coalesce(a.t2, b.t2) AS t2, CASE WHEN a.e IS NOT NULL THEN 1 ELSE 0 END AS new, CASE WHEN b.e IS NOT NULL THEN 1 ELSE 0 END AS old FROM pairs a FULL JOIN pairs b ON a.e = b.e + 1 AND a.t1 = b.t1 AND a.t2 = b.t2")
register("op_join_theta", lambda s, d: (lambda t: t.alias("a").join(t.alias("b"), (F.col("a.e") == F.col("b.e")) & (F.col("a.tag") < F.col("b.tag"))).groupBy("a.e").agg(F.count("*").alias("pairs")).select("e", "pairs"))(qualify_tags(stats(s, d), 2)), f"{_BASE} SELECT a.e, count(*) AS pairs FROM q a JOIN q b ON a.e = b.e AND a.tag < b.tag GROUP BY ALL")


def _range_join(s, d):
    w = window_sizes(events_stream(s, d), EVENTS).select("e", (F.col("e") * DAY).alias("lo"), (F.col("e") * DAY + DAY).alias("hi"))
    docs = events_stream(s, d).select("doc", F.unix_seconds("ts").alias("sec")).withColumn("b", F.floor(F.col("sec") / DAY))
    # The interval is cut into buckets of its own length, so the range condition gets an equal key.
    return docs.join(w.withColumn("b", F.col("e")), "b").where("sec >= lo and sec < hi").groupBy("e").agg(F.count("*").alias("n"))


register("op_join_range", _range_join, f"{_BASE} SELECT e, count(*) AS n FROM sizes JOIN docs ON sec >= e * {DAY} AND sec < (e + 1) * {DAY} GROUP BY e")


def _as_of(s, d):
    """For each order the latest earlier one of the same customer, by union and a carried-forward value."""
    o = load(s, d, "orders").select("o_custkey", "o_orderkey", F.unix_seconds(F.col("o_orderdate").cast("timestamp")).alias("sec"))
    marked = o.select("o_custkey", "sec", F.lit(0).alias("side"), "o_orderkey", F.lit(None).cast("bigint").alias("asked")).unionAll(o.select("o_custkey", F.col("sec"), F.lit(-1).alias("side"), F.lit(None).cast("bigint"), F.col("o_orderkey")))
    order = Window.partitionBy("o_custkey").orderBy("sec", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return marked.withColumn("last", F.max(F.when(F.col("o_orderkey").isNotNull(), F.struct("sec", "o_orderkey"))).over(order)).where("asked is not null").select(F.col("asked").alias("o_orderkey"), F.coalesce("last.sec", F.lit(-1)).alias("before_sec"))


register("op_join_as_of", _as_of, "WITH o AS (SELECT o_custkey, o_orderkey, CAST(floor(epoch(o_orderdate)) AS BIGINT) AS sec FROM orders) SELECT a.o_orderkey, coalesce(max(b.sec), -1) AS before_sec FROM o a LEFT JOIN o b ON a.o_custkey = b.o_custkey AND b.sec < a.sec GROUP BY a.o_orderkey")
register("op_agg_hash", lambda s, d: load(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"), F.min("value").alias("lo"), F.max("value").alias("hi")), "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total, min(value) AS lo, max(value) AS hi FROM events GROUP BY ALL")
register("op_agg_collect", lambda s, d: load(s, d, "events").withColumn("e", day()).groupBy("e").agg(F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("kinds")), f"SELECT e, string_agg(event_type, ',' ORDER BY event_type) AS kinds FROM (SELECT DISTINCT {_E} AS e, event_type FROM events) GROUP BY ALL")
register("op_agg_distinct", lambda s, d: load(s, d, "events").withColumn("e", day()).groupBy("e").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("event_type").alias("kinds")), f"SELECT {_E} AS e, count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS kinds FROM events GROUP BY ALL")
register("op_agg_approx", lambda s, d: load(s, d, "events").agg((F.abs(F.approx_count_distinct("user_id", 0.01) / F.count_distinct("user_id") - 1) < 0.05).alias("close")), "SELECT true AS close")
for _kind in ("rollup", "cube"):
    register(f"op_agg_{_kind}", lambda s, d, k=_kind: getattr(load(s, d, "documents"), k)("lang", "source").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars")), f"SELECT lang, source, count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents GROUP BY {_kind.upper()}(lang, source)")


def _grouping_sets(s, d):
    load(s, d, "documents").createOrReplaceTempView("tagsurge_documents")
    return s.sql("SELECT lang, source, count(*) AS n FROM tagsurge_documents GROUP BY GROUPING SETS ((lang), (source), ())")


register("op_agg_grouping_sets", _grouping_sets, "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
register("op_agg_pivot", lambda s, d: load(s, d, "events").withColumn("e", day()).groupBy("e").pivot("event_type", ["click", "view"]).count().na.fill(0), f"SELECT {_E} AS e, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY ALL")
register("op_agg_conditional", lambda s, d: load(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("value") > 50).alias("large"), F.max_by("event_id", F.struct("value", "event_id")).alias("top"), F.round(F.stddev_samp("value"), 5).alias("sd"), F.round(F.covar_pop("value", "event_id"), 3).alias("covar"), F.round(F.regr_slope("value", "event_id"), 6).alias("slope"), F.round(F.percentile("value", 0.5), 6).alias("median")), "SELECT user_id, count(*) FILTER (value > 50) AS large, arg_max(event_id, (value, event_id)) AS top, round(stddev_samp(value), 5) AS sd, round(covar_pop(value, event_id), 3) AS covar, round(regr_slope(value, event_id), 6) AS slope, round(quantile_cont(value, 0.5), 6) AS median FROM events GROUP BY ALL")


def _ranks(s, d):
    w = Window.partitionBy("e").orderBy(F.col("c").desc())
    u = Window.partitionBy("e").orderBy(F.col("c").desc(), "tag")
    return stats(s, d).select("e", "tag", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"), F.ntile(4).over(u).alias("quarter"))


register("op_window_ranks", _ranks, f"{_BASE} SELECT e, tag, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd, CAST(ntile(4) OVER (PARTITION BY e ORDER BY c DESC, tag) AS INTEGER) AS quarter FROM stats WINDOW w AS (PARTITION BY e ORDER BY c DESC)")


def _offsets(s, d):
    w = Window.partitionBy("tag").orderBy("e")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    near = w.rangeBetween(-3, 0)
    return stats(s, d).select("e", "tag", F.lag("c").over(w).alias("before"), F.lead("c").over(w).alias("after"), F.first("c").over(whole).alias("first"), F.last("c").over(whole).alias("last"), F.nth_value("c", 2).over(whole).alias("second"), F.max("c").over(near).alias("top_near"), F.round(F.avg("c").over(near), 9).alias("moving")).na.fill(-1)


register("op_window_frames", _offsets, f"{_BASE} SELECT e, tag, coalesce(lag(c) OVER w, -1) AS before, coalesce(lead(c) OVER w, -1) AS after, first_value(c) OVER v AS first, last_value(c) OVER v AS last, coalesce(nth_value(c, 2) OVER v, -1) AS second, max(c) OVER (PARTITION BY tag ORDER BY e RANGE BETWEEN 3 PRECEDING AND CURRENT ROW) AS top_near, round(avg(c) OVER (PARTITION BY tag ORDER BY e RANGE BETWEEN 3 PRECEDING AND CURRENT ROW), 9) AS moving FROM stats WINDOW w AS (PARTITION BY tag ORDER BY e), v AS (PARTITION BY tag ORDER BY e ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
register("op_top_global", lambda s, d: pairs(s, d).orderBy(F.col("n12").desc(), "e", "t1", "t2").limit(15).select("e", "t1", "t2", "n12"), f"{_PAIRS} SELECT e, t1, t2, n12 FROM pairs ORDER BY n12 DESC, e, t1, t2 LIMIT 15")
register("op_limit_offset", lambda s, d: stats(s, d).orderBy(F.col("c").desc(), "e", "tag").offset(5).limit(10), f"{_BASE} SELECT e, tag, c FROM stats ORDER BY c DESC, e, tag LIMIT 10 OFFSET 5")
register("op_set_union", lambda s, d: documents_stream(s, d).select("doc", F.explode("tags").alias("tag")).unionByName(load(s, d, "documents").select(F.col("doc_id").alias("doc"), F.concat(F.lit("lang:"), "lang").alias("tag"))).groupBy("tag").agg(F.count("*").alias("n")).where("n > 20"), f"SELECT tag, count(*) AS n FROM (SELECT doc, tag FROM ({sql.STREAMS['documents'][1]}) UNION ALL SELECT doc_id, 'lang:' || lang FROM documents) GROUP BY tag HAVING count(*) > 20")
_DAY1, _DAY2 = 19_740, 19_741
_TWO = f"{_PAIRS} SELECT t1, t2 FROM pairs WHERE e = {_DAY2} {{op}} SELECT t1, t2 FROM pairs WHERE e = {_DAY1}"
for _name, _method, _op in (("intersect", "intersect", "INTERSECT"), ("except", "exceptAll", "EXCEPT")):
    register(f"op_set_{_name}", lambda s, d, m=_method: (lambda p: getattr(p.where(f"e = {_DAY2}").select("t1", "t2"), m)(p.where(f"e = {_DAY1}").select("t1", "t2")))(pairs(s, d)), _TWO.format(op=_op))
register("op_strings", lambda s, d: load(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)).alias("host"), F.size(F.regexp_extract_all("html", F.lit("<p>"), 0)).alias("paragraphs"), F.length(F.regexp_replace("url", "[0-9]+", "")).alias("len"), F.concat_ws("-", F.substring("url", 1, 4), F.trim(F.lit(" x "))).alias("mark")), "SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) AS host, CAST(len(regexp_extract_all(html, '<p>')) AS INTEGER) AS paragraphs, CAST(length(regexp_replace(url, '[0-9]+', '', 'g')) AS INTEGER) AS len, concat_ws('-', substring(url, 1, 4), trim(' x ')) AS mark FROM pages")
register("op_dates", lambda s, d: load(s, d, "events").select("event_id", F.date_format(F.date_trunc("hour", F.col("ts").cast("timestamp")), "yyyy-MM-dd HH:mm:ss").alias("hour"), F.dayofweek("ts").alias("dow"), F.date_format(F.window(F.col("ts").cast("timestamp"), "6 hours").getField("end"), "yyyy-MM-dd HH:mm:ss").alias("closes")), "SELECT event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow, strftime(time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '2024-01-01') + INTERVAL '6 hours', '%Y-%m-%d %H:%M:%S') AS closes FROM events")
register("op_arrays", lambda s, d: events_stream(s, d).select("doc", F.array_join(F.array_sort(F.transform(F.filter("tags", lambda t: ~t.startswith("k")), F.upper)), "|").alias("x"), F.size(F.array_union("tags", F.array(F.lit("click")))).alias("n"), F.aggregate("tags", F.lit(0), lambda a, t: a + F.length(t)).alias("chars")), "WITH t AS (SELECT event_id AS doc, [event_type, 'k' || json_extract_string(props, '$.k'), 'band' || CAST(CAST(floor(value / 10) AS BIGINT) AS VARCHAR)] AS tags FROM events) SELECT doc, array_to_string(list_sort(list_transform(list_filter(tags, lambda x: NOT starts_with(x, 'k')), lambda x: upper(x))), '|') AS x, CAST(len(list_distinct(list_append(tags, 'click'))) AS INTEGER) AS n, CAST(list_sum(list_transform(tags, lambda x: length(x))) AS INTEGER) AS chars FROM t")
register("op_maps", lambda s, d: stats(s, d).where("c > 20").groupBy("e").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("tag", "c")))).alias("m")).select("e", F.explode(F.transform_values("m", lambda k, v: v * 2))).select("e", F.col("key").alias("tag"), F.col("value").alias("twice")), f"{_BASE} SELECT e, tag, c * 2 AS twice FROM stats WHERE c > 20")
register("op_json", lambda s, d: load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.to_json(F.struct(F.col("user_id").alias("u"))).alias("j")), """SELECT event_id, json_extract_string(props, '$.k') AS k, '{"u":' || user_id || '}' AS j FROM events""")
register("op_null_math", lambda s, d: load(s, d, "events").select("event_id", F.round(F.try_divide("value", F.col("user_id") - 3), 6).alias("q"), F.round(F.log2(F.col("value") + 1), 6).alias("l"), F.coalesce(F.nullif("event_type", F.lit("click")), F.lit("-")).alias("k"), F.greatest(F.ceil("value"), F.lit(10)).alias("g")), "SELECT event_id, round(CASE WHEN user_id <> 3 THEN value / (user_id - 3) END, 6) AS q, round(log2(value + 1), 6) AS l, coalesce(nullif(event_type, 'click'), '-') AS k, CAST(greatest(ceil(value), 10) AS BIGINT) AS g FROM events")
register("op_dedupe", lambda s, d: load(s, d, "documents").groupBy(F.md5("text").alias("h")).agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("copies")).select("doc_id", "copies"), "SELECT min(doc_id) AS doc_id, count(*) AS copies FROM documents GROUP BY md5(text)")


def _sessions(s, d):
    rows = load(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    found = rows.groupBy("user_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count("*").alias("n"))
    return found.select("user_id", F.unix_seconds("w.start").alias("start"), "n")


register("op_session_window", _sessions, "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL '12 hours' THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM s GROUP BY user_id, sid")
register("op_stratified_sample", lambda s, d: events_stream(s, d).where(F.col("doc") % 10 == 7).groupBy(day().alias("e")).agg(F.count("*").alias("n")), f"SELECT {_E} AS e, count(*) AS n FROM events WHERE event_id % 10 = 7 GROUP BY ALL")


def _subqueries(s, d):
    stats(s, d).createOrReplaceTempView("tagsurge_stats")
    return s.sql("""WITH means AS (SELECT e, avg(c) AS mean FROM tagsurge_stats GROUP BY e)
        SELECT t.e, t.tag, t.c FROM tagsurge_stats t JOIN means m ON m.e = t.e WHERE t.c > 3 * m.mean AND t.tag IN (SELECT tag FROM tagsurge_stats GROUP BY tag HAVING count(*) > 20)
        AND EXISTS (SELECT 1 FROM tagsurge_stats p WHERE p.tag = t.tag AND p.e = t.e - 1) AND t.c < (SELECT max(c) FROM tagsurge_stats)""")


register("op_subqueries", _subqueries, f"{_BASE} SELECT t.e, t.tag, t.c FROM stats t WHERE t.c > 3 * (SELECT avg(c) FROM stats m WHERE m.e = t.e) AND t.tag IN (SELECT tag FROM stats GROUP BY tag HAVING count(*) > 20) AND EXISTS (SELECT 1 FROM stats p WHERE p.tag = t.tag AND p.e = t.e - 1) AND t.c < (SELECT max(c) FROM stats)")
register("op_lateral_tags", lambda s, d: load(s, d, "events").select("event_id", F.explode(F.array_compact(F.array(*event_tags()))).alias("tag")), f"SELECT doc AS event_id, tag FROM ({sql.STREAMS['events'][1]}) WHERE tag IS NOT NULL")
register("op_sql_surface", lambda s, d: detect_sql(s, events_stream(s, d), EVENTS).select("e", "rank", "t1", "t2", F.round("score", 6).alias("score")), f"{_DETECT} SELECT e, CAST(rank AS INTEGER) AS rank, t1, t2, round(score, 6) AS score FROM ranked")
_SHARE = "CAST('0x' || substr(md5(CAST({} AS VARCHAR)), 1, 8) AS BIGINT) % 100"
register("op_sample_hash", lambda s, d: sample_stream(events_stream(s, d), 10).select("doc"), f"SELECT event_id AS doc FROM events WHERE {_SHARE.format('event_id')} < 10")
register("op_sample_strata", lambda s, d: sample_strata(load(s, d, "documents"), F.col("lang"), {"en": 50, "fr": 20}, F.col("doc_id")).select("doc_id", "lang"), f"SELECT doc_id, lang FROM documents WHERE {_SHARE.format('doc_id')} < CASE lang WHEN 'en' THEN 50 WHEN 'fr' THEN 20 ELSE 0 END")


def _forecast_udf(s, d):
    """The closed form of the forecast beside a pandas aggregate over the same values: equal to nine digits."""
    let_workers_import(s)
    dense = densify_history(pairs(s, d), evaluation_calendar(window_sizes(events_stream(s, d), EVENTS)), EVENTS.rho)
    closed = score_history(dense, EVENTS).select("e", "t1", "t2", F.round("pred", 9).alias("pred"))
    past = dense.select(F.explode(F.sequence(F.lit(1), F.lit(EVENTS.rho))).alias("j"), "e", "t1", "t2", "corr")
    lagged = past.select((F.col("e") + F.col("j")).alias("e"), "t1", "t2", (-F.col("j")).alias("j"), "corr")
    full = dense.select("e", "t1", "t2").crossJoin(s.range(1, EVENTS.rho + 1).select((-F.col("id")).cast("int").alias("j"))).join(lagged, ["e", "t1", "t2", "j"], "left").na.fill(0.0, ["corr"])
    smoothed = full.repartition("e", "t1", "t2").sortWithinPartitions("e", "t1", "t2", "j").groupBy("e", "t1", "t2").agg(forecast_udf(EVENTS.weights())("j", "corr").alias("udf"))
    return closed.join(smoothed, ["e", "t1", "t2"]).select("e", "t1", "t2", (F.abs(F.col("pred") - F.col("udf")) < 1e-8).alias("same"))


register("op_forecast_udf", _forecast_udf, f"{_PAIRS}, {sql.history(EVENTS)} SELECT e, t1, t2, true AS same FROM scored")
