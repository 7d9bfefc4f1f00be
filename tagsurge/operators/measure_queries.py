"""Queries of the accuracy, significance and cost measures."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.config import DECAY_MICROBLOG, DECAY_NEWS
from tagsurge.operators import measures as m
from tagsurge.operators import oracle_text as sql
from tagsurge.operators.burst import detect_bursts
from tagsurge.operators.burst_queries import ONSET, baseline, grouped_sql, tag_history, topic_docs_sql
from tagsurge.operators.detect import detect_emergent, scored_pairs, sweep_seeds
from tagsurge.operators.detector_queries import DOCUMENTS, EVENTS, ORDERS, STREAM
from tagsurge.operators.phases import LOG_SCHEMA, run_log
from tagsurge.operators.registry import register
from tagsurge.operators.topics import diversify, group_documents, topic_documents
from tagsurge.operators.windows import tag_stats, window_sizes
from tagsurge.plans.stored import stored
from tagsurge.sources.streams import documents_stream, events_stream, load, orders_stream, planted_hot, planted_stream

# Judgements: a stand-in from labels, both systems judged by the same rule.


def judged(s, d) -> DataFrame:
    """Both systems' rankings of the documents stream, with some submissions sent twice."""
    tagged, labels = documents_stream(s, d), load(s, d, "labels")
    pairs = detect_emergent(tagged, DOCUMENTS)
    events = detect_bursts(tagged, DOCUMENTS)
    one = m.judge_by_labels(topic_documents(pairs, tagged, DOCUMENTS), pairs, labels, "psd")
    two = m.judge_by_labels(group_documents(events, tagged, DOCUMENTS), events, labels, "bg")
    rows = one.unionAll(two)
    return m.dedupe_judgements(rows.unionAll(rows.where("e % 3 = 0")))


_PSD = sql.detector("documents", DOCUMENTS)
_BG = baseline("documents", DOCUMENTS)
_MARKS = "marks AS (SELECT doc_id AS doc, min(quality) AS quality, max(toxic) AS toxic FROM labels GROUP BY ALL)"
JUDGED = f"""WITH psd AS ({_PSD}, {topic_docs_sql()}, {_MARKS},
        fit AS (SELECT e, rank, CAST(min(quality) = 1 AND max(toxic) = 0 AS INTEGER) AS relevant FROM tdocs JOIN marks USING (doc) GROUP BY ALL)
        SELECT 'psd' AS system, e, rank, coalesce(relevant, 0) AS relevant FROM ranked LEFT JOIN fit USING (e, rank)),
    bg AS ({_BG}, {_MARKS},
        each AS (SELECT e, rank, unnest(string_split(tags, ',')) AS tag, len(string_split(tags, ',')) AS size FROM granked),
        full_docs AS (SELECT e, rank, doc FROM each JOIN dt USING (e, tag) GROUP BY e, rank, doc, size HAVING count(*) = size),
        fit AS (SELECT e, rank, CAST(min(quality) = 1 AND max(toxic) = 0 AS INTEGER) AS relevant FROM full_docs JOIN marks USING (doc) GROUP BY ALL)
        SELECT 'bg' AS system, e, rank, coalesce(relevant, 0) AS relevant FROM granked LEFT JOIN fit USING (e, rank)),
    judged AS (SELECT system, 'j' || e AS judge, e, CAST(rank AS INTEGER) AS rank, relevant FROM (FROM psd UNION ALL FROM bg)),
    ks AS (SELECT unnest(range(1, 21)) AS k)"""
PRECISION = """precisions AS (SELECT system, k, sum(hits) / CAST(count(*) * k AS DOUBLE) AS precision FROM
    (SELECT system, judge, e, k, sum(relevant) AS hits FROM judged JOIN ks ON rank <= k GROUP BY ALL) GROUP BY system, k)"""
DIFFS = """each AS (SELECT system, judge, e, sum(relevant) / CAST(20 AS DOUBLE) AS p FROM judged WHERE rank <= 20 GROUP BY ALL),
    diffs AS (SELECT a.judge, a.e, a.p - b.p AS d FROM each a JOIN each b USING (judge, e) WHERE a.system = 'psd' AND b.system = 'bg')"""
register("dedupe_judgements", judged, f"{JUDGED} SELECT system, judge, e, rank, relevant FROM judged")
register(
    "precision_at_k",
    lambda s, d: m.precision_at(judged(s, d)).select("system", "k", F.round("precision", 6).alias("precision")),
    f"{JUDGED}, {PRECISION} SELECT system, CAST(k AS INTEGER) AS k, round(precision, 6) AS precision FROM precisions",
)
register(
    "ndcg_at_k",
    lambda s, d: m.ndcg_at(judged(s, d)).select("system", "k", F.round("ndcg", 6).alias("ndcg")),
    f"""{JUDGED}, ideal AS (SELECT *, row_number() OVER (PARTITION BY system, judge, e ORDER BY relevant DESC, rank) AS best FROM judged),
    sums AS (SELECT system, judge, e, k, sum(CASE WHEN rank <= k THEN relevant / log2(rank + 1) ELSE 0 END) AS dcg, sum(CASE WHEN best <= k THEN relevant / log2(best + 1) ELSE 0 END) AS top FROM ideal CROSS JOIN ks GROUP BY ALL)
    SELECT system, CAST(k AS INTEGER) AS k, round(avg(CASE WHEN top > 0 THEN dcg / top ELSE 0 END), 6) AS ndcg FROM sums GROUP BY ALL""",
)
register(
    "mean_relevant",
    lambda s, d: m.mean_relevant(judged(s, d)).select("system", F.round("noteworthy", 6).alias("noteworthy")),
    f"{JUDGED} SELECT system, round(avg(hits), 6) AS noteworthy FROM (SELECT system, judge, e, sum(relevant) AS hits FROM judged GROUP BY ALL) GROUP BY ALL",
)
register(
    "quality_ratio",
    lambda s, d: m.quality_ratio(m.precision_at(judged(s, d)), 20, "psd", "bg").select(F.round("a", 6).alias("psd"), F.round("b", 6).alias("bg"), F.round("ratio", 6).alias("ratio")),
    f"{JUDGED}, {PRECISION} SELECT round(a, 6) AS psd, round(b, 6) AS bg, round(a / nullif(b, 0), 6) AS ratio FROM (SELECT max(precision) FILTER (system = 'psd') AS a, max(precision) FILTER (system = 'bg') AS b FROM precisions WHERE k = 20)",
)
register(
    "paired_t",
    lambda s, d: m.paired_t(m.paired_differences(judged(s, d), "psd", "bg")).select("n", F.round("t", 6).alias("t"), "df"),
    f"{JUDGED}, {DIFFS} SELECT count(d) AS n, round(avg(d) / nullif(stddev_samp(d) / sqrt(count(d)), 0), 6) AS t, count(d) - 1 AS df FROM diffs",
)
_FISHER_EXACT = f"""{JUDGED}, {DIFFS}, numbered AS (SELECT row_number() OVER (ORDER BY judge, e) - 1 AS i, d FROM diffs),
    trials AS (SELECT id, sum(CASE WHEN (id >> i) & 1 = 1 THEN d ELSE -d END) AS s FROM (SELECT unnest(range(CAST(pow(2, (SELECT count(*) FROM numbered)) AS BIGINT))) AS id) CROSS JOIN numbered GROUP BY id)
    SELECT (SELECT CAST(count(*) AS INTEGER) FROM numbered) AS n, count(*) AS permutations, round(count(*) FILTER (abs(s) >= abs((SELECT sum(d) FROM numbered)) - 1e-9) / CAST(count(*) AS DOUBLE), 9) AS p FROM trials"""
register("fisher_exact", lambda s, d: m.fisher(stored(m.paired_differences(judged(s, d), "psd", "bg"), "differences")).select("n", "permutations", F.round("p", 9).alias("p")), _FISHER_EXACT)
register("fisher_sampled", lambda s, d: m.fisher(stored(m.paired_differences(judged(s, d), "psd", "bg"), "differences"), exact_up_to=0))
register(
    "fisher_sampled_agrees",
    lambda s, d: m.fisher_agreement(stored(m.paired_differences(judged(s, d), "psd", "bg"), "differences")).select("n", F.round("exact", 9).alias("exact"), "close"),
    f"SELECT n, p AS exact, true AS close FROM ({_FISHER_EXACT})",
)
# The same tests over NDCG.
_NDCG_DIFFS = """ideal AS (SELECT *, row_number() OVER (PARTITION BY system, judge, e ORDER BY relevant DESC, rank) AS best FROM judged),
    each AS (SELECT system, judge, e, CASE WHEN top > 0 THEN dcg / top ELSE 0 END AS p FROM (SELECT system, judge, e, sum(CASE WHEN rank <= 20 THEN round(relevant / log2(rank + 1), 12) ELSE 0 END) AS dcg,
        sum(CASE WHEN best <= 20 THEN round(relevant / log2(best + 1), 12) ELSE 0 END) AS top FROM ideal GROUP BY ALL)),
    diffs AS (SELECT a.judge, a.e, a.p - b.p AS d FROM each a JOIN each b USING (judge, e) WHERE a.system = 'psd' AND b.system = 'bg')"""


def _ndcg_differences(s, d):
    return m.paired_differences(judged(s, d), "psd", "bg", measure="ndcg")


register(
    "paired_t_ndcg",
    lambda s, d: m.paired_t(_ndcg_differences(s, d)).select("n", F.round("t", 6).alias("t"), "df"),
    f"{JUDGED}, {_NDCG_DIFFS} SELECT count(d) AS n, round(avg(d) / nullif(stddev_samp(d) / sqrt(count(d)), 0), 6) AS t, count(d) - 1 AS df FROM diffs",
)
register("fisher_exact_ndcg", lambda s, d: m.fisher(stored(_ndcg_differences(s, d), "differences")).select("n", "permutations", F.round("p", 9).alias("p")), _FISHER_EXACT.replace(DIFFS, _NDCG_DIFFS))


def _t_p_values(s, d):
    rows = judged(s, d)
    tests = [m.paired_t(m.paired_differences(rows, "psd", "bg", measure=x)).select(F.lit(x).alias("measure"), "n", "t", "df") for x in ("precision", "ndcg")]
    return m.t_p_values(tests[0].unionAll(tests[1]))


register("paired_t_p_values", _t_p_values)

# Relative accuracy of seed shares.
_SHARES = (10, 20, 40, 70)


def _accuracies(tagged, cfg, shares=_SHARES):
    """(percent, evaluations, accuracy): all shares from one pass over the pairs."""
    swept = stored(sweep_seeds(tagged, cfg, [*shares, 100]), "sweep")
    full = swept.where("percent = 100")
    out = None
    for p in shares:
        row = m.relative_accuracy(swept.where(F.col("percent") == p), full, ["t1", "t2"]).select(F.lit(p).alias("percent"), "evaluations", F.round("accuracy", 6).alias("accuracy"))
        out = row if out is None else out.unionAll(row)
    return out


def _relacc(stream):
    adapter, cfg = STREAM[stream]
    return lambda s, d: _accuracies(stored(adapter(s, d), "tagged"), cfg)


def _relacc_sql(stream):
    _, cfg = STREAM[stream]
    rows = [f"SELECT {p} AS percent, e, t1, t2 FROM ({sql.detector(stream, replace(cfg, seed_percent=p))} SELECT e, t1, t2 FROM ranked)" for p in (*_SHARES, 100)]
    return f"""WITH r AS ({' UNION ALL '.join(rows)}), total AS (SELECT e, count(*) AS n FROM r WHERE percent = 100 GROUP BY ALL),
    hits AS (SELECT a.percent, a.e, count(*) AS h FROM r a JOIN r b ON b.percent = 100 AND a.e = b.e AND a.t1 = b.t1 AND a.t2 = b.t2 WHERE a.percent < 100 GROUP BY ALL)
    SELECT CAST(p AS INTEGER) AS percent, count(*) AS evaluations, round(avg(coalesce(h, 0) / CAST(n AS DOUBLE)), 6) AS accuracy FROM total CROSS JOIN (SELECT unnest([10, 20, 40, 70]) AS p) LEFT JOIN hits ON hits.percent = p AND hits.e = total.e GROUP BY ALL"""


for _stream in ("orders", "documents"):
    register(f"relacc_{_stream}", _relacc(_stream), _relacc_sql(_stream))


def _relacc_tagset(s, d):
    tagged = documents_stream(s, d)
    sets = [diversify(detect_emergent(tagged, replace(DOCUMENTS, seed_percent=p)), tagged, DOCUMENTS) for p in (40, 100)]
    return m.relative_accuracy(sets[0], sets[1], ["tags"]).select("evaluations", F.round("accuracy", 6).alias("accuracy"))


register(
    "relacc_tagset",
    _relacc_tagset,
    f"""WITH a AS ({grouped_sql('documents', replace(DOCUMENTS, seed_percent=40), 'jaccard')} SELECT e, tags FROM grouped), b AS ({grouped_sql('documents', DOCUMENTS, 'jaccard')} SELECT e, tags FROM grouped),
    h AS (SELECT e, count(*) AS h FROM a JOIN b USING (e, tags) GROUP BY ALL), t AS (SELECT e, count(*) AS n FROM b GROUP BY ALL)
    SELECT count(*) AS evaluations, round(avg(coalesce(h, 0) / CAST(n AS DOUBLE)), 6) AS accuracy FROM t LEFT JOIN h USING (e)""",
)


def _soft(s, d):
    tagged = documents_stream(s, d)
    sets = [diversify(detect_emergent(tagged, replace(DOCUMENTS, seed_percent=p)), tagged, DOCUMENTS) for p in (40, 100)]
    return m.soft_accuracy(sets[0], sets[1]).select("evaluations", F.round("accuracy", 6).alias("accuracy"))


register(
    "relacc_soft",
    _soft,
    f"""WITH a AS ({grouped_sql('documents', replace(DOCUMENTS, seed_percent=40), 'jaccard')} SELECT e, rank, string_split(tags, ',') AS s FROM grouped), b AS ({grouped_sql('documents', DOCUMENTS, 'jaccard')} SELECT e, rank, string_split(tags, ',') AS s FROM grouped),
    f AS (SELECT b.e, b.rank, max(coalesce(len(list_intersect(a.s, b.s)) / CAST(len(list_distinct(list_concat(a.s, b.s))) AS DOUBLE), 0)) AS fit FROM b LEFT JOIN a USING (e) GROUP BY ALL)
    SELECT count(*) AS evaluations, round(avg(x), 6) AS accuracy FROM (SELECT e, avg(fit) AS x FROM f GROUP BY e)""",
)


# What single evaluation phases take. The clock is the machine's, so there is no SQL.
#: Evaluations timed for each variant.
TIMED = 2
#: Stream, settings and width of a bucket of tags.
TIMED_STREAMS = {"events": (events_stream, EVENTS, 25), "documents": (documents_stream, DOCUMENTS, 50)}
_LOGS: dict[tuple[str, str, str], list] = {}


def phase_log(s, d, stream: str = "documents") -> DataFrame:
    """Phases of all shares, both history lengths and the baseline; measured once a session and table."""
    key = (s.sparkContext.applicationId, d, stream)
    if key not in _LOGS:
        adapter, cfg, _ = TIMED_STREAMS[stream]
        _LOGS[key] = [tuple(r) for r in run_log(adapter(s, d), cfg, evaluations=TIMED).collect()]
    return s.createDataFrame(_LOGS[key], LOG_SCHEMA)


def runtime_by_history(log: DataFrame) -> DataFrame:
    """(variant, one column of mean seconds a history length)."""
    return log.groupBy("variant").pivot("rho").agg(F.avg("seconds")).withColumnsRenamed({"2": "rho2", "4": "rho4"})


for _stream, (_, _, _width) in TIMED_STREAMS.items():
    register(f"runtime_log_{_stream}", lambda s, d, x=_stream: phase_log(s, d, x))
    register(f"runtime_by_history_{_stream}", lambda s, d, x=_stream: runtime_by_history(phase_log(s, d, x)))
    register(f"runtime_by_tags_{_stream}", lambda s, d, x=_stream, w=_width: m.runtime_by_bucket(phase_log(s, d, x), "n_tags", w))
    register(f"runtime_by_documents_{_stream}", lambda s, d, x=_stream: m.runtime_by_bucket(phase_log(s, d, x), "n_docs", 25))


def _tradeoff(s, d):
    adapter, cfg, _ = TIMED_STREAMS["documents"]
    seconds = phase_log(s, d).where("rho = 4").groupBy("variant").agg(F.avg("seconds").alias("seconds"))
    accuracy = _accuracies(adapter(s, d), cfg).select(F.concat(F.lit("psd"), F.col("percent").cast("string")).alias("variant"), "accuracy")
    return m.tradeoff_table(seconds, accuracy.unionAll(s.createDataFrame([("psd100", 1.0)], "variant string, accuracy double")))


register("tradeoff", _tradeoff)

# Counters of pairs.
_COUNTERS = """, tg AS (SELECT e, count(*) AS n_tags FROM q GROUP BY ALL)"""
_P20 = replace(EVENTS, seed_percent=20)
register(
    "pair_counters_psd",
    lambda s, d: m.pair_counters(events_stream(s, d), _P20),
    f"""WITH {sql.base('events', _P20)}, {sql.seeds(_P20)}, {sql.pairs(_P20)}, {sql.history(_P20)}{_COUNTERS},
    ini AS (SELECT a.e, count(*) AS i FROM seeds a JOIN seeds b ON a.e = b.e AND a.tag < b.tag AND (a.is_seed OR b.is_seed) GROUP BY ALL),
    rel AS (SELECT e, count(*) FILTER (n12 > 0) AS a, count(*) FILTER (n12 = 0) AS b FROM scored GROUP BY ALL)
    SELECT sizes.e, 'psd' AS variant, coalesce(n_tags, 0) AS n_tags, n AS n_docs, coalesce(i, 0) AS initial_pairs, coalesce(a, 0) AS new_related, coalesce(b, 0) AS old_related FROM sizes LEFT JOIN tg USING (e) LEFT JOIN ini USING (e) LEFT JOIN rel USING (e)""",
)
_BG_PAIRS = "bp AS (SELECT a.e, a.tag AS src, b.tag AS dst, count(*) AS n12 FROM dt a JOIN dt b ON a.e = b.e AND a.doc = b.doc AND a.tag < b.tag JOIN bursty x ON x.e = a.e AND x.tag = a.tag JOIN bursty y ON y.e = b.e AND y.tag = b.tag GROUP BY ALL HAVING count(*) > 2)"
register(
    "pair_counters_bg",
    lambda s, d: m.pair_counters(events_stream(s, d), EVENTS, "bg"),
    f"""WITH {sql.base('events', EVENTS)}, {tag_history(EVENTS)}, {_BG_PAIRS}{_COUNTERS},
    ini AS (SELECT e, count(*) * (count(*) - 1) // 2 AS i FROM bursty GROUP BY ALL), rel AS (SELECT e, count(*) AS a FROM bp GROUP BY ALL)
    SELECT sizes.e, 'bg' AS variant, coalesce(n_tags, 0) AS n_tags, n AS n_docs, coalesce(i, 0) AS initial_pairs, coalesce(a, 0) AS new_related, CAST(0 AS BIGINT) AS old_related FROM sizes LEFT JOIN tg USING (e) LEFT JOIN ini USING (e) LEFT JOIN rel USING (e)""",
)
register(
    "initial_pair_share_bg",
    lambda s, d: m.initial_pair_share(m.pair_counters(events_stream(s, d), EVENTS, "bg"), m.pair_counters(events_stream(s, d), EVENTS)).select(F.round("share", 6).alias("share")),
    f"""WITH {sql.base('events', EVENTS)}, {tag_history(EVENTS)}, b AS (SELECT e, count(*) AS b FROM bursty GROUP BY ALL), t AS (SELECT e, count(*) AS t FROM q GROUP BY ALL)
    SELECT round(avg((coalesce(b, 0) * (coalesce(b, 0) - 1) // 2) / CAST(t * (t - 1) // 2 AS DOUBLE)), 6) AS share FROM t LEFT JOIN b USING (e) WHERE t > 1""",
)

# Damping, leverage, planted events, profiles.
for _name, (_adapter, _cfg), _peak in (("events", STREAM["events"], 5), ("orders", STREAM["orders"], 5)):
    register(
        f"fit_decay_{_name}",
        lambda s, d, a=_adapter, c=_cfg, p=_peak: m.fit_decay(tag_stats(a(s, d), c), p, 4).select("tag", "peak", F.round("decay", 6).alias("decay")),
        f"""WITH {sql.base(_name, _cfg)}, tops AS (SELECT tag, c AS peak, e AS top_e FROM (SELECT *, row_number() OVER (PARTITION BY tag ORDER BY c DESC, e) AS r FROM stats) WHERE r = 1 AND c > {_peak})
        SELECT tag, peak, round(-sum((e - top_e) * ln(c / CAST(peak AS DOUBLE))) / sum((e - top_e) * (e - top_e)), 6) AS decay FROM stats JOIN tops USING (tag) WHERE e - top_e BETWEEN 1 AND 4 GROUP BY ALL""",
    )
register("fit_decay_mean", lambda s, d: m.fit_decay(tag_stats(events_stream(s, d), EVENTS), 5, 4).agg(F.count("*").alias("topics"), F.round(F.avg(F.round("decay", 9)), 6).alias("decay")), f"WITH x AS (SELECT tag, round(-sum((e - top_e) * ln(c / CAST(peak AS DOUBLE))) / sum((e - top_e) * (e - top_e)), 9) AS decay FROM (WITH {sql.base('events', EVENTS)} SELECT stats.*, peak, top_e FROM stats JOIN (SELECT tag, c AS peak, e AS top_e FROM (SELECT *, row_number() OVER (PARTITION BY tag ORDER BY c DESC, e) AS r FROM stats) WHERE r = 1 AND c > 5) USING (tag)) WHERE e - top_e BETWEEN 1 AND 4 GROUP BY tag) SELECT count(*) AS topics, round(avg(decay), 6) AS decay FROM x")


def _damping(s, d):
    return m.damped_evaluations(window_sizes(events_stream(s, d), EVENTS), (DECAY_NEWS, DECAY_MICROBLOG)).select("decay", "e", "n", "distance", F.round("damping", 9).alias("damping"), F.round("damped", 6).alias("damped"), F.round("half_life", 6).alias("half_life"))


register(
    "damping_table",
    _damping,
    f"""WITH {sql.base('events', EVENTS)}, far AS (SELECT decay, e, n, (SELECT max(e) FROM sizes) - e AS distance FROM sizes CROSS JOIN (SELECT CAST(unnest([0.38, 0.2]) AS DOUBLE) AS decay))
    SELECT decay, e, n, distance, round(exp(-decay * distance), 9) AS damping, round(n * exp(-decay * distance), 6) AS damped, round(ln(2) / decay, 6) AS half_life FROM far""",
)


def _overturn(s, d):
    return m.overturns(scored_pairs(events_stream(s, d), EVENTS)).select("e", "t1", "t2", *[F.round(c, 6).alias(c) for c in ("error_ratio", "log_ratio", "linear_ratio")])


register(
    "overturn_ratio",
    _overturn,
    f"""WITH {sql.base('events', EVENTS)}, {sql.seeds(EVENTS)}, {sql.pairs(EVENTS)}, {sql.history(EVENTS)},
    errs AS (SELECT e, t1, t2, round(err, 9) AS x, pop FROM scored WHERE round(err, 9) > 0),
    beside AS (SELECT *, lag(x) OVER w AS stronger, lag(pop) OVER w AS p FROM errs WINDOW w AS (PARTITION BY e ORDER BY x DESC, t1, t2))
    SELECT e, t1, t2, round(stronger / x, 6) AS error_ratio, round(pow(p, -(1 - 1 / (stronger / x))), 6) AS log_ratio, round(stronger / x, 6) AS linear_ratio FROM beside WHERE stronger IS NOT NULL""",
)


def _planted(s, d):
    ranking = detect_emergent(planted_stream(events_stream(s, d), ONSET), EVENTS)
    spec = s.createDataFrame([("evt_a", "evt_b", ONSET)], "t1 string, t2 string, onset bigint")
    return m.planted_found(ranking, spec, 20)


register("planted_recall", _planted, f"{sql.detector(sql.planted(ONSET), EVENTS)} SELECT 'evt_a' AS t1, 'evt_b' AS t2, CAST({ONSET} AS BIGINT) AS onset, min(e) AS first_seen, min(e) - {ONSET} AS delay, count(*) > 0 AS found FROM ranked WHERE t1 = 'evt_a' AND t2 = 'evt_b' AND e >= {ONSET}")
register(
    "planted_hot_negative",
    lambda s, d: detect_emergent(planted_hot(events_stream(s, d), ONSET), EVENTS).where("t1 = 'calm' and t2 = 'hot'").select("e", "rank", F.round("score", 6).alias("score")),
    f"{sql.detector(sql.planted_hot(ONSET), EVENTS)} SELECT e, CAST(rank AS INTEGER) AS rank, round(score, 6) AS score FROM ranked WHERE t1 = 'calm' AND t2 = 'hot'",
)
register(
    "ranking_diversity",
    lambda s, d: m.ranking_diversity(detect_emergent(events_stream(s, d), EVENTS)),
    f"{sql.detector('events', EVENTS)} SELECT e, count(DISTINCT rank) AS topics, count(DISTINCT tag) AS distinct_tags FROM (SELECT e, rank, unnest([t1, t2]) AS tag FROM ranked) GROUP BY ALL",
)
register(
    "stream_profile",
    lambda s, d: m.stream_profile(orders_stream(s, d), ORDERS).select("e", "docs", "tags", F.round("tags_a_doc", 6).alias("tags_a_doc")),
    f"WITH {sql.base('orders', ORDERS)} SELECT sizes.e, n AS docs, tags, round(held / CAST(n AS DOUBLE), 6) AS tags_a_doc FROM sizes JOIN (SELECT e, count(DISTINCT tag) AS tags, count(*) AS held FROM dt GROUP BY ALL) USING (e)",
)
