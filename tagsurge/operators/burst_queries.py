"""Queries of the baseline, the plainer rankings, and what is done with rankings."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagsurge.operators import oracle_text as sql
from tagsurge.operators.burst import bursty_graph, bursty_tags, detect_bursts, event_popularity, group_bursty, hot_topics, trending_tags
from tagsurge.operators.detect import detect_emergent
from tagsurge.operators.detector_queries import DAY, DOCUMENTS, EVENTS, ORDERS, STREAM
from tagsurge.operators.pairs import pair_stats
from tagsurge.operators.registry import register
from tagsurge.operators.tagging import block_tags, category_tags, classify_tags, extract_hashtags, phrase_runs, tag_entities
from tagsurge.operators.topics import detect_emergent_sets, diversify, pair_timeline, personalise, sample_documents
from tagsurge.operators.windows import qualify_tags, tag_stats, window_sizes
from tagsurge.sources.streams import events_stream, load, orders_stream, planted_stream


def tag_history(cfg, frequency: str = "CAST(c AS DOUBLE)") -> str:
    """CTE bursty (e, tag, freq, pred, burstiness) by the dense product of tags and evaluations."""
    total = " + ".join(f"lag(freq, {j + 1}, 0) OVER (PARTITION BY tag ORDER BY e) * {w!r}::DOUBLE" for j, w in enumerate(cfg.weights()))
    return f"""
    tagdense AS (SELECT cal.e, t.tag, coalesce(f.freq, 0) AS freq FROM (SELECT DISTINCT tag FROM q) t CROSS JOIN cal
        LEFT JOIN (SELECT e, tag, {frequency} AS freq FROM q JOIN sizes USING (e)) f ON f.e = cal.e AND f.tag = t.tag),
    bursty AS (SELECT *, (freq - pred) / freq AS burstiness FROM (SELECT *, {total} AS pred FROM tagdense) WHERE freq > 0 AND freq > pred)"""


def burst_edges(edge_min: int) -> str:
    return f"""
    edges AS (SELECT a.e, a.tag AS src, b.tag AS dst, count(*) AS n12 FROM dt a JOIN dt b ON a.e = b.e AND a.doc = b.doc AND a.tag < b.tag
        WHERE (a.e, a.tag) IN (SELECT (e, tag) FROM bursty) AND (b.e, b.tag) IN (SELECT (e, tag) FROM bursty) GROUP BY ALL HAVING count(*) > {edge_min})"""


GROUPS = """
    reach AS (SELECT e, tag, tag AS other FROM bursty UNION
        SELECT r.e, r.tag, x.b FROM reach r JOIN (SELECT e, src AS a, dst AS b FROM edges UNION ALL SELECT e, dst, src FROM edges) x ON x.e = r.e AND x.a = r.other),
    groups AS (SELECT e, tag, min(other) AS component FROM reach GROUP BY ALL)"""
POPULARITY = """
    gsize AS (SELECT e, component, count(*) AS size FROM groups GROUP BY ALL),
    held AS (SELECT e, component, doc, count(*) AS held FROM dt JOIN groups USING (e, tag) GROUP BY ALL),
    gpop AS (SELECT e, component, coalesce(docs, 0) AS docs, n, coalesce(docs, 0) / CAST(n AS DOUBLE) AS pop FROM gsize JOIN sizes USING (e)
        LEFT JOIN (SELECT e, component, count(*) AS docs FROM held JOIN gsize USING (e, component) WHERE held = size GROUP BY ALL) USING (e, component))"""


def events_of(cfg) -> str:
    return f"""
    gscore AS (SELECT e, component, string_agg(tag, ',' ORDER BY tag) AS tags, avg(burstiness) AS avg_burstiness FROM groups JOIN bursty USING (e, tag) GROUP BY ALL),
    gscored AS (SELECT *, CASE WHEN pop > 0 THEN avg_burstiness / abs(ln(CASE WHEN pop >= 1 THEN 1 - 1 / (2.0::DOUBLE * n) ELSE pop END)) ELSE 0 END AS score FROM gscore JOIN gpop USING (e, component)),
    granked AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY e ORDER BY round(score, 9) DESC, tags) AS rank FROM gscored) WHERE rank <= {cfg.k})"""


def baseline(stream: str, cfg, edge_min: int | None = None) -> str:
    return "WITH RECURSIVE " + ",".join([sql.base(stream, cfg), tag_history(cfg), burst_edges(cfg.min_docs if edge_min is None else edge_min), GROUPS, POPULARITY, events_of(cfg)])


BURSTS_OUT = "SELECT e, CAST(rank AS INTEGER) AS rank, tags, round(avg_burstiness, 6) AS avg_burstiness, round(pop, 9) AS pop, round(score, 6) AS score FROM granked"


def bursts_out(df: DataFrame) -> DataFrame:
    return df.select("e", "rank", "tags", F.round("avg_burstiness", 6).alias("avg_burstiness"), F.round("pop", 9).alias("pop"), F.round("score", 6).alias("score"))


for _name, _frequency, _sql in (("bursty_tags_events", "count", "CAST(c AS DOUBLE)"), ("bursty_tags_share", "share", "c / CAST(n AS DOUBLE)")):

    def _bursty(s, d, f=_frequency):
        tagged = events_stream(s, d)
        return bursty_tags(tag_stats(tagged, EVENTS), window_sizes(tagged, EVENTS), EVENTS, f).select("e", "tag", F.round("freq", 9).alias("freq"), F.round("pred", 9).alias("pred"), F.round("burstiness", 9).alias("burstiness"))

    register(_name, _bursty, f"WITH {sql.base('events', EVENTS)}, {tag_history(EVENTS, _sql)} SELECT e, tag, round(freq, 9) AS freq, round(pred, 9) AS pred, round(burstiness, 9) AS burstiness FROM bursty")


def _graph_parts(s: SparkSession, d: str):
    tagged = events_stream(s, d)
    bursty = bursty_tags(tag_stats(tagged, EVENTS), window_sizes(tagged, EVENTS), EVENTS)
    return tagged, bursty, bursty_graph(tagged, bursty, EVENTS)


def _groups(s, d):
    _, bursty, edges = _graph_parts(s, d)
    return group_bursty(edges, bursty)


def _event_pop(s, d):
    tagged, bursty, edges = _graph_parts(s, d)
    return event_popularity(group_bursty(edges, bursty), tagged, EVENTS).select("e", "component", "docs", F.round("pop", 9).alias("pop"))


_HEAD = "WITH RECURSIVE " + ",".join([sql.base("events", EVENTS), tag_history(EVENTS), burst_edges(EVENTS.min_docs), GROUPS, POPULARITY])
register("bursty_graph", lambda s, d: _graph_parts(s, d)[2], f"{_HEAD} SELECT e, src, dst, n12 FROM edges")
register("bursty_groups", _groups, f"{_HEAD} SELECT e, tag, component FROM groups")
register("event_popularity", _event_pop, f"{_HEAD} SELECT e, component, docs, round(pop, 9) AS pop FROM gpop")
for _name in ("events", "orders", "documents"):
    _adapter, _cfg = STREAM[_name]
    register(f"bg_{_name}", lambda s, d, a=_adapter, c=_cfg: bursts_out(detect_bursts(a(s, d), c)), f"{baseline(_name, _cfg)} {BURSTS_OUT}")
register("bg_edge_one", lambda s, d: bursts_out(detect_bursts(events_stream(s, d), EVENTS, edge_min=0)), f"{baseline('events', EVENTS, 0)} {BURSTS_OUT}")
for _rho in (2, 4):
    _cfg = replace(EVENTS, rho=_rho)
    register(f"bg_events_rho{_rho}", lambda s, d, c=_cfg: bursts_out(detect_bursts(events_stream(s, d), c)), f"{baseline('events', _cfg)} {BURSTS_OUT}")

register(
    "hot_topics",
    lambda s, d: hot_topics(pair_stats(events_stream(s, d), EVENTS), 20),
    f"""WITH {sql.base('events', EVENTS)}, {sql.seeds(EVENTS)}, {sql.pairs(EVENTS)} SELECT e, CAST(rank AS INTEGER) AS rank, t1, t2, n12 FROM
    (SELECT *, row_number() OVER (PARTITION BY e ORDER BY n12 DESC, t1, t2) AS rank FROM pairs) WHERE rank <= 20""",
)
register(
    "trending_tags",
    lambda s, d: trending_tags(tag_stats(events_stream(s, d), EVENTS), 20),
    f"WITH {sql.base('events', EVENTS)} SELECT e, CAST(rank AS INTEGER) AS rank, tag, c FROM (SELECT *, row_number() OVER (PARTITION BY e ORDER BY c DESC, tag) AS rank FROM stats) WHERE rank <= 20",
)
register(
    "trending_tags_change",
    lambda s, d: trending_tags(tag_stats(events_stream(s, d), EVENTS), 20, "change"),
    f"""WITH {sql.base('events', EVENTS)}, m AS (SELECT a.e, a.tag, a.c - coalesce(b.c, 0) AS change FROM stats a LEFT JOIN stats b ON a.tag = b.tag AND b.e = a.e - 1)
    SELECT e, CAST(rank AS INTEGER) AS rank, tag, change FROM (SELECT *, row_number() OVER (PARTITION BY e ORDER BY change DESC, tag) AS rank FROM m) WHERE rank <= 20""",
)

# Topics of three tags.
TRIPLES = replace(ORDERS, min_docs=7)
_TRIPLE_SQL = f"""WITH {sql.base('orders', TRIPLES)}, {sql.seeds(TRIPLES)},
    sup AS (SELECT a.e, a.tag AS t1, b.tag AS t2, count(*) AS n FROM dt a JOIN dt b ON a.e = b.e AND a.doc = b.doc AND a.tag < b.tag GROUP BY ALL),
    tri AS (SELECT a.e, a.tag AS t1, b.tag AS t2, c.tag AS t3, count(*) AS n12 FROM dt a JOIN dt b ON a.e = b.e AND a.doc = b.doc AND a.tag < b.tag
        JOIN dt c ON c.e = b.e AND c.doc = b.doc AND b.tag < c.tag GROUP BY ALL HAVING count(*) > {TRIPLES.min_docs}),
    sets AS (SELECT tri.*, sa.c + sb.c + sc.c - x.n - y.n - z.n + n12 AS anyof, sizes.n FROM tri JOIN stats sa ON sa.e = tri.e AND sa.tag = t1 JOIN stats sb ON sb.e = tri.e AND sb.tag = t2
        JOIN stats sc ON sc.e = tri.e AND sc.tag = t3 JOIN sup x ON x.e = tri.e AND x.t1 = tri.t1 AND x.t2 = tri.t2 JOIN sup y ON y.e = tri.e AND y.t1 = tri.t1 AND y.t2 = tri.t3
        JOIN sup z ON z.e = tri.e AND z.t1 = tri.t2 AND z.t2 = tri.t3 JOIN sizes ON sizes.e = tri.e),
    tpairs AS (SELECT e, t1, t2, t3, n12, n12 / CAST(anyof AS DOUBLE) * (n12 / CAST(n AS DOUBLE)) AS corr, n12 / CAST(n AS DOUBLE) AS pop FROM sets),
    {sql.history(TRIPLES, 't1, t2, t3', 'tpairs')}, {sql.ranking(TRIPLES, 't1, t2, t3')}
    SELECT e, CAST(rank AS INTEGER) AS rank, t1, t2, t3, n12, round(corr, 9) AS corr, round(pred, 9) AS pred, round(score, 6) AS score FROM ranked"""
register(
    "psd_triples_orders",
    lambda s, d: detect_emergent_sets(orders_stream(s, d), TRIPLES, 3).select("e", "rank", "t1", "t2", "t3", "n12", F.round("corr", 9).alias("corr"), F.round("pred", 9).alias("pred"), F.round("score", 6).alias("score")),
    _TRIPLE_SQL,
)

# Grouping of topics that describe the same documents.
#: Day index of the planted onset.
ONSET = 19_738
PLANTED_DOCS, PLANTED_TAGS = sql.planted(ONSET)


def topic_docs_sql() -> str:
    return "tdocs AS (SELECT r.e, r.rank, a.doc FROM ranked r JOIN dt a ON a.e = r.e AND a.tag = r.t1 JOIN dt b ON b.e = r.e AND b.tag = r.t2 AND b.doc = a.doc)"


def grouped_sql(stream, cfg, overlap: str, percent: int = 80) -> str:
    whole = {"jaccard": "ca + cb - m", "min": "least(ca, cb)", "both": "greatest(ca, cb)"}[overlap]
    head = sql.detector(stream, cfg).replace("WITH ", "WITH RECURSIVE ", 1)
    return f"""{head}, {topic_docs_sql()},
    tsize AS (SELECT e, rank, count(*) AS c FROM tdocs GROUP BY ALL),
    met AS (SELECT a.e, a.rank AS ra, b.rank AS rb, count(*) AS m FROM tdocs a JOIN tdocs b ON a.e = b.e AND a.doc = b.doc AND a.rank < b.rank GROUP BY ALL),
    links AS (SELECT met.e, ra, rb FROM (SELECT met.*, x.c AS ca, y.c AS cb FROM met JOIN tsize x ON x.e = met.e AND x.rank = ra JOIN tsize y ON y.e = met.e AND y.rank = rb) met WHERE m * 100 >= ({whole}) * {percent}),
    treach AS (SELECT e, rank, rank AS other FROM ranked UNION SELECT r.e, r.rank, x.b FROM treach r JOIN (SELECT e, ra AS a, rb AS b FROM links UNION ALL SELECT e, rb, ra FROM links) x ON x.e = r.e AND x.a = r.other),
    tcomp AS (SELECT e, rank, min(other) AS component FROM treach GROUP BY ALL),
    ttags AS (SELECT e, component, string_agg(tag, ',' ORDER BY tag) AS tags FROM (SELECT DISTINCT e, component, unnest([t1, t2]) AS tag FROM ranked JOIN tcomp USING (e, rank)) GROUP BY ALL),
    tsets AS (SELECT e, component, max(score) AS score, count(*) AS members FROM ranked JOIN tcomp USING (e, rank) GROUP BY ALL),
    grouped AS (SELECT e, row_number() OVER (PARTITION BY e ORDER BY round(score, 9) DESC, tags) AS rank, tags, members, score FROM tsets JOIN ttags USING (e, component))"""


GROUPED_OUT = "SELECT e, CAST(rank AS INTEGER) AS rank, tags, members, round(score, 6) AS score FROM grouped"


def _diverse(adapter, cfg, overlap):
    def run(s, d):
        tagged = adapter(s, d)
        return diversify(detect_emergent(tagged, cfg), tagged, cfg, overlap=overlap).select("e", "rank", "tags", "members", F.round("score", 6).alias("score"))

    return run


for _overlap in ("jaccard", "min", "both"):
    register(f"diversify_documents_{_overlap}", _diverse(STREAM["documents"][0], DOCUMENTS, _overlap), f"{grouped_sql('documents', DOCUMENTS, _overlap)} {GROUPED_OUT}")
register("diversify_planted", _diverse(lambda s, d: planted_stream(events_stream(s, d), ONSET), EVENTS, "jaccard"), f"{grouped_sql((PLANTED_DOCS, PLANTED_TAGS), EVENTS, 'jaccard')} {GROUPED_OUT}")


def _three_days(adapter):
    def run(s, d):
        tagged = adapter(s, d)
        return diversify(detect_emergent(tagged, EVENTS), tagged, EVENTS).where(F.col("e").between(ONSET, ONSET + 2)).select("e", "rank", "tags", F.round("score", 6).alias("score"))

    return run


_THREE_OUT = f"SELECT e, CAST(rank AS INTEGER) AS rank, tags, round(score, 6) AS score FROM grouped WHERE e BETWEEN {ONSET} AND {ONSET + 2}"
register("events_three_days", _three_days(events_stream), f"{grouped_sql('events', EVENTS, 'jaccard')} {_THREE_OUT}")
register("events_three_days_planted", _three_days(lambda s, d: planted_stream(events_stream(s, d), ONSET)), f"{grouped_sql((PLANTED_DOCS, PLANTED_TAGS), EVENTS, 'jaccard')} {_THREE_OUT}")


# Personal order, samples, time lines.
def _profile(s: SparkSession, d: str) -> DataFrame:
    """Shares of the tags in user 1's own events."""
    own = events_stream(s, d).join(load(s, d, "events").where("user_id = 1").select(F.col("event_id").alias("doc")), "doc", "left_semi")
    tags = own.select(F.explode("tags").alias("tag"))
    return tags.groupBy("tag").agg(F.count("*").alias("w")).select("tag", F.col("w").cast("double").alias("weight"))


def _personal(method):
    def run(s, d):
        tagged = events_stream(s, d)
        return personalise(detect_emergent(tagged, EVENTS), tagged, _profile(s, d), EVENTS, method).select("e", "rank", "t1", "t2", F.round("affinity", 5).alias("affinity"))

    return run


_EVENT_TAGS = sql.STREAMS["events"][1]
for _method, _part in (("tfidf", "weight * share * ln(docs / CAST(df AS DOUBLE))"), ("lm", "weight * ln(0.5 * share + 0.5 * df / CAST(mass AS DOUBLE))")):
    register(
        f"personalise_{_method}",
        _personal(_method),
        f"""{sql.detector('events', EVENTS)}, {topic_docs_sql()},
        terms AS (SELECT t.e, t.rank, dt.tag, count(*) AS tf FROM tdocs t JOIN dt ON dt.e = t.e AND dt.doc = t.doc GROUP BY ALL),
        lens AS (SELECT e, rank, sum(tf) AS length FROM terms GROUP BY ALL),
        every AS (SELECT tag, count(*) AS df FROM ({_EVENT_TAGS}) WHERE tag IS NOT NULL GROUP BY ALL),
        prof AS (SELECT tag, CAST(count(*) AS DOUBLE) AS weight FROM ({_EVENT_TAGS}) t JOIN events ON event_id = doc WHERE user_id = 1 AND tag IS NOT NULL GROUP BY ALL),
        wanted AS (SELECT tag, weight, df, (SELECT count(*) FROM docs) AS docs, (SELECT sum(df) FROM every) AS mass FROM prof JOIN every USING (tag)),
        asked AS (SELECT l.e, l.rank, w.*, coalesce(t.tf, 0) / CAST(l.length AS DOUBLE) AS share FROM lens l CROSS JOIN wanted w LEFT JOIN terms t ON t.e = l.e AND t.rank = l.rank AND t.tag = w.tag)
        SELECT r.e, CAST(r.rank AS INTEGER) AS rank, t1, t2, round(affinity, 5) AS affinity FROM ranked r JOIN (SELECT e, rank, round(sum({_part}), 9) AS affinity FROM asked GROUP BY ALL) USING (e, rank)""",
    )


def _samples(s, d):
    tagged = events_stream(s, d)
    return sample_documents(detect_emergent(tagged, EVENTS), tagged, EVENTS, 3).select("e", "rank", "doc", "nth")


register("sample_documents", _samples, f"{sql.detector('events', EVENTS)}, {topic_docs_sql()} SELECT e, CAST(rank AS INTEGER) AS rank, doc, CAST(nth AS INTEGER) AS nth FROM (SELECT *, row_number() OVER (PARTITION BY e, rank ORDER BY doc) AS nth FROM tdocs) WHERE nth <= 3")
for _stream, (_t1, _t2) in {"events": ("click", "band3"), "orders": ("Brand#11", "Brand#12")}.items():
    _adapter, _cfg = STREAM[_stream]
    register(
        f"pair_timeline_{_stream}",
        lambda s, d, a=_adapter, c=_cfg, x=_t1, y=_t2: pair_timeline(a(s, d), x, y, c),
        f"""WITH {sql.base(_stream, _cfg)}, own AS (SELECT e, doc, bool_or(tag = '{_t1}') AS a, bool_or(tag = '{_t2}') AS b FROM dt GROUP BY ALL)
        SELECT cal.e, cal.n, count(*) FILTER (a) AS c1, count(*) FILTER (b) AS c2, count(*) FILTER (a AND b) AS n12 FROM cal LEFT JOIN own USING (e) GROUP BY ALL""",
    )


# Tags from texts, columns and vectors.
def _gazetteer(s: SparkSession, d: str) -> DataFrame:
    """All three-word phrases of the benchmark and all part names."""
    runs = phrase_runs(F.col("text"), 3)[2]
    return load(s, d, "benchmark").select(F.explode(runs).alias("phrase")).unionAll(load(s, d, "part").select(F.lower("p_name"))).distinct()


_RUN = "list_transform(range(1, len(w) - {n} + 2), lambda i: array_to_string(w[i : i + {n} - 1], ' '))"
register(
    "entity_tags_documents",
    lambda s, d: tag_entities(load(s, d, "documents").where("text is not null"), _gazetteer(s, d), 3, "doc_id").select("doc", F.array_join("tags", "|").alias("tags")),
    rf"""WITH bw AS (SELECT list_filter(string_split_regex(lower(text), '[ \t\n\r]+'), lambda x: x <> '') AS w FROM benchmark),
    gaz AS (SELECT DISTINCT unnest({_RUN.format(n=3)}) AS phrase FROM bw UNION SELECT lower(p_name) FROM part),
    dw AS (SELECT doc_id AS doc, list_filter(string_split_regex(lower(text), '[ \t\n\r]+'), lambda x: x <> '') AS w FROM documents WHERE text IS NOT NULL),
    runs AS (SELECT DISTINCT doc, unnest(list_concat({_RUN.format(n=1)}, {_RUN.format(n=2)}, {_RUN.format(n=3)})) AS phrase FROM dw)
    SELECT doc, string_agg(phrase, '|' ORDER BY phrase) AS tags FROM runs JOIN gaz USING (phrase) GROUP BY doc""",
)
register(
    "hashtags_pages",
    lambda s, d: load(s, d, "pages").select("page_id", F.array_join(F.array_sort(extract_hashtags(F.col("url"))), ",").alias("tags")).where("tags <> ''"),
    r"SELECT * FROM (SELECT page_id, array_to_string(list_sort(list_distinct(list_transform(regexp_extract_all(url, '#(\w+)', 1), lambda x: lower(x)))), ',') AS tags FROM pages) WHERE tags <> ''",
)
register(
    "category_tags_documents",
    lambda s, d: load(s, d, "documents").select("doc_id", F.array_join(category_tags(None, ["lang", "source"]), ",").alias("tags")),
    "SELECT doc_id, array_to_string(list_filter(['lang:' || lang, 'source:' || source], lambda x: x IS NOT NULL), ',') AS tags FROM documents",
)


def _classified(s, d):
    vectors = load(s, d, "embeddings").where("embedding is not null")
    parts = vectors.select("label", F.posexplode("embedding").alias("i", "x")).groupBy("label", "i").agg(F.round(F.avg(F.col("x").cast("double")), 9).alias("x"))
    centres = parts.groupBy("label").agg(F.array_sort(F.collect_list(F.struct("i", "x"))).alias("p")).select("label", F.col("p.x").alias("centre"))
    return classify_tags(vectors, centres)


register(
    "classify_embeddings",
    _classified,
    """WITH x AS (SELECT vec_id, label, unnest(embedding) AS v, generate_subscripts(embedding, 1) AS i FROM embeddings),
    c AS (SELECT label, i, round(avg(CAST(v AS DOUBLE)), 9) AS m FROM x GROUP BY ALL),
    f AS (SELECT vec_id, c.label, round(sum(v * m), 6) AS fit FROM x JOIN c USING (i) GROUP BY ALL)
    SELECT vec_id, tag FROM (SELECT vec_id, label AS tag, row_number() OVER (PARTITION BY vec_id ORDER BY fit DESC, label) AS r FROM f) WHERE r = 1""",
)
_BLOCKED = ["click", "view", "k0"]
register(
    "blocklist_events",
    lambda s, d: tag_stats(block_tags(events_stream(s, d), _BLOCKED), EVENTS),
    f"WITH {sql.base('events', EVENTS)} SELECT e, tag, c FROM stats WHERE tag NOT IN ('click', 'view', 'k0')",
)
