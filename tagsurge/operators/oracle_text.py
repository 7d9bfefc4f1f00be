"""SQL texts for DuckDB that restate the engine's results independently.

Histories are restated over the dense product of all pairs and evaluations, which the engine never
builds.
"""

from __future__ import annotations

from tagsurge.config import DetectorConfig

_ORIGIN = 1_704_067_200  # seconds of 2024-01-01

STREAMS = {
    "events": (
        "SELECT event_id AS doc, CAST(floor(epoch(ts)) AS BIGINT) AS sec FROM events",
        """SELECT DISTINCT event_id AS doc, unnest([event_type, 'k' || json_extract_string(props, '$.k'),
           'band' || CAST(CAST(floor(value / 10) AS BIGINT) AS VARCHAR)]) AS tag FROM events""",
    ),
    "orders": (
        "SELECT o_orderkey AS doc, CAST(floor(epoch(o_orderdate)) AS BIGINT) AS sec FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem JOIN part ON l_partkey = p_partkey)",
        """SELECT DISTINCT o_orderkey AS doc, unnest(list_concat([p_brand, p_type], string_split(p_name, ' '))) AS tag
           FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey""",
    ),
    "documents": (
        f"SELECT doc_id AS doc, {_ORIGIN} + doc_id * 60 AS sec FROM documents WHERE text IS NOT NULL",
        r"""SELECT DISTINCT doc, tag FROM (SELECT doc_id AS doc, regexp_replace(unnest(string_split_regex(lower(text), '[ \t\n\r]+')), '[^\p{L}]', '', 'g') AS tag
           FROM documents WHERE text IS NOT NULL) WHERE length(tag) >= 7""",
    ),
    "user_days": (
        "SELECT DISTINCT user_id * 100000 + CAST(floor(epoch(ts)) AS BIGINT) // 86400 AS doc, CAST(floor(epoch(ts)) AS BIGINT) // 86400 * 86400 AS sec FROM events",
        """SELECT DISTINCT user_id * 100000 + CAST(floor(epoch(ts)) AS BIGINT) // 86400 AS doc,
           unnest([event_type, 'k' || json_extract_string(props, '$.k')]) AS tag FROM events""",
    ),
    "pages": (
        f"SELECT page_id AS doc, {_ORIGIN} + page_id * 60 AS sec FROM pages WHERE html IS NOT NULL",
        """SELECT DISTINCT doc, tag FROM (SELECT page_id AS doc, unnest(list_concat(regexp_extract_all(html, '<a href="/([^"]*)"', 1),
           [regexp_extract(url, '^[a-z]+://([^/?#]+)', 1), 'lang:' || regexp_extract(html, '<html lang="([a-z]+)"', 1)])) AS tag FROM pages WHERE html IS NOT NULL)""",
    ),
    "conversations": (
        f"SELECT conv_id * 10 + turn AS doc, {_ORIGIN} + (conv_id * 10 + turn) * 60 AS sec FROM conversations WHERE text IS NOT NULL",
        r"""SELECT DISTINCT doc, tag FROM (SELECT conv_id * 10 + turn AS doc, regexp_replace(unnest(string_split_regex(lower(text), '[ \t\n\r]+')), '[^\p{L}]', '', 'g') AS tag
           FROM conversations WHERE text IS NOT NULL) WHERE length(tag) >= 4 UNION SELECT conv_id * 10 + turn, role FROM conversations WHERE text IS NOT NULL AND role IS NOT NULL""",
    ),
}


def planted(onset: int) -> tuple[str, str]:
    docs, tags = STREAMS["events"]
    e = "sec // 86400"
    extra = " UNION ALL ".join(
        [
            f"SELECT doc, 'evt_a' FROM ({docs}) WHERE doc % 10 = 3",
            f"SELECT doc, 'evt_b' FROM ({docs}) WHERE doc % 10 = CASE WHEN {e} < {onset} THEN 7 ELSE 3 END",
        ]
    )
    return docs, f"SELECT doc, tag FROM ({tags}) UNION ALL {extra}"


def planted_hot(peak: int) -> tuple[str, str]:
    docs, tags = STREAMS["events"]
    extra = f"SELECT doc, 'calm' FROM ({docs}) WHERE doc % 10 IN (3, 4) UNION ALL SELECT doc, 'hot' FROM ({docs}) WHERE doc % 10 = 4 OR (sec // 86400 = {peak} AND doc % 10 IN (0, 2, 6, 8))"
    return docs, f"SELECT doc, tag FROM ({tags}) UNION ALL {extra}"


def base(stream: str | tuple[str, str], cfg: DetectorConfig) -> str:
    """CTEs docs, act (e, doc), sizes (e, n), cal (e, n), dt (e, doc, tag), stats (e, tag, c), q."""
    docs, tags = STREAMS[stream] if isinstance(stream, str) else stream
    s, w = cfg.step, cfg.window
    return f"""
    docs AS ({docs}),
    act AS (SELECT unnest(range(sec // {s}, (sec + {w}) // {s})) AS e, doc FROM docs),
    sizes AS (SELECT e, count(*) AS n FROM act GROUP BY e),
    cal AS (SELECT c.e, coalesce(n, 0) AS n FROM (SELECT unnest(range(min(e), max(e) + 1)) AS e FROM sizes) c LEFT JOIN sizes USING (e)),
    dt AS (SELECT e, doc, tag FROM act JOIN (SELECT * FROM ({tags}) WHERE tag IS NOT NULL) USING (doc)),
    stats AS (SELECT e, tag, count(*) AS c FROM dt GROUP BY ALL),
    q AS (SELECT * FROM stats WHERE c > {cfg.min_docs})"""


def seeds(cfg: DetectorConfig) -> str:
    """CTE seeds (e, tag, c, seed_rank, is_seed) and what it needs."""
    if cfg.seed_mode == "all" or cfg.seed_mode == "popularity" and cfg.seed_count is None and cfg.seed_percent >= 100:
        return "seeds AS (SELECT *, 1 AS seed_rank, true AS is_seed FROM q)"
    moved = "moved AS (SELECT q.e, q.tag, q.c, q.c - coalesce(p.c, 0) AS change FROM q LEFT JOIN stats p ON p.tag = q.tag AND p.e = q.e - 1)"
    source, order = {
        "popularity": ("q", "c DESC"),
        "volatility": ("moved", "abs(change) DESC"),
        "mix": ("mixed", "mix DESC"),
    }[cfg.seed_mode]
    mixed = f"mixed AS (SELECT *, round({cfg.mix_weight} * percent_rank() OVER (PARTITION BY e ORDER BY c) + {1 - cfg.mix_weight} * percent_rank() OVER (PARTITION BY e ORDER BY abs(change)), 9) AS mix FROM moved)"
    bound = str(cfg.seed_count) if cfg.seed_count is not None else f"(count(*) OVER (PARTITION BY e) * {cfg.seed_percent} + 99) // 100"
    final = f"seeds AS (SELECT *, seed_rank <= bound AS is_seed FROM (SELECT *, row_number() OVER (PARTITION BY e ORDER BY {order}, tag) AS seed_rank, {bound} AS bound FROM {source}))"
    return ", ".join([*([moved] if source != "q" else []), *([mixed] if source == "mixed" else []), final])


def corr_of(kind: str) -> str:
    jaccard, support = "(n12 / CAST(c1 + c2 - n12 AS DOUBLE))", "(n12 / CAST(n AS DOUBLE))"
    return {"product": f"{jaccard} * {support}", "jaccard": jaccard, "support": support}[kind]


def pairs(cfg: DetectorConfig) -> str:
    """CTE pairs (e, t1, t2, n12, c1, c2, n, corr, pop)."""
    return f"""
    pairs0 AS (
        SELECT a.e, a.tag AS t1, b.tag AS t2, count(*) AS n12, any_value(sa.c) AS c1, any_value(sb.c) AS c2
        FROM dt a JOIN dt b ON a.e = b.e AND a.doc = b.doc AND a.tag < b.tag
        JOIN seeds sa ON sa.e = a.e AND sa.tag = a.tag JOIN seeds sb ON sb.e = b.e AND sb.tag = b.tag
        WHERE sa.is_seed OR sb.is_seed GROUP BY a.e, a.tag, b.tag HAVING count(*) > {cfg.min_docs}),
    pairs AS (SELECT *, {corr_of(cfg.corr_kind)} AS corr, n12 / CAST(n AS DOUBLE) AS pop FROM pairs0 JOIN sizes USING (e))"""


def raw_of(cfg: DetectorConfig, err: str, pop: str, n: str) -> str:
    if cfg.pop_kind == "log":
        value = f"{err} / abs(ln(CASE WHEN {pop} >= 1 THEN 1 - 1 / (2.0::DOUBLE * {n}) ELSE {pop} END))"
    else:
        value = f"{err} * {pop}" if cfg.pop_kind == "linear" else err
    return f"CASE WHEN {err} > 0 AND {pop} > 0 THEN {value} ELSE 0.0::DOUBLE END"


def error_of(cfg: DetectorConfig, v: str, pred: str) -> str:
    return f"CASE WHEN {v} > 0 THEN ({v} - {pred}){f' / {v}' if cfg.error_kind == 'relative' else ''} ELSE 0.0::DOUBLE END"


def history(cfg: DetectorConfig, keys: str = "t1, t2", source: str = "pairs") -> str:
    """CTE scored (e, keys, n12, corr, pop, n, pred, err, raw, score) of stored topics, by the dense product."""
    over = f"OVER (PARTITION BY {keys} ORDER BY e)"
    lag = lambda c, k: f"lag({c}, {k}, 0) {over}" if k else c
    total = lambda first, weights: " + ".join(f"{lag('corr', first + j)} * {w!r}::DOUBLE" for j, w in enumerate(weights))
    damp = cfg.damping()
    pred = total(1, cfg.weights())
    carried = ""
    pred_source = "dense"
    if cfg.history_mode == "carried":
        on = " AND ".join(f"a.{k.strip()} = b.{k.strip()}" for k in keys.split(","))
        carried = f""",
    found AS (SELECT *, sum(fresh) OVER (PARTITION BY {keys} ORDER BY e) AS episode FROM (
        SELECT {keys}, e, corr, CASE WHEN e - lag(e) {over} <= {cfg.rho} THEN 0 ELSE 1 END AS fresh FROM dense WHERE corr > 0)),
    told AS (SELECT {', '.join('a.' + k.strip() for k in keys.split(','))}, a.e, sum(b.corr * {cfg.alpha} * pow({1 - cfg.alpha}, a.e - b.e - 1)) AS told
        FROM found a JOIN found b ON {on} AND a.episode = b.episode AND b.e < a.e GROUP BY ALL),
    dense2 AS (SELECT dense.*, coalesce(told, 0) AS carried FROM dense LEFT JOIN told USING ({keys}, e))"""
        pred, pred_source = "carried", "dense2"
    if cfg.smooth in ("off", "literal"):
        score = "raw"
    elif cfg.history_mode in ("stored", "carried"):
        score = f"greatest({', '.join(f'{lag("raw", k)} * {damp[k]!r}::DOUBLE' for k in range(cfg.rho + 1))})"
    else:
        terms = []
        for k in range(cfg.rho + 1):
            if cfg.history_mode == "single_forecast":
                p = "pred"
            elif k == cfg.rho:
                continue
            else:
                left = cfg.rho - k
                weights = [cfg.alpha * (1 - cfg.alpha) ** j for j in range(left)]
                if cfg.start == "oldest":
                    weights[-1] = (1 - cfg.alpha) ** (left - 1)
                p = f"({total(k + 1, weights)})"
            terms.append(f"({raw_of(cfg, '(' + error_of(cfg, lag('corr', k), p) + ')', lag('pop', k), lag('n', k))}) * {damp[k]!r}::DOUBLE")
        score = f"greatest({', '.join(terms)})"
    return f"""
    dense AS (
        SELECT e, {keys}, cal.n, coalesce(n12, 0) AS n12, coalesce(corr, 0) AS corr, coalesce(pop, 0) AS pop
        FROM (SELECT DISTINCT {keys} FROM {source}) CROSS JOIN cal LEFT JOIN (SELECT e, {keys}, n12, corr, pop FROM {source}) USING (e, {keys})){carried},
    predicted AS (SELECT *, {pred} AS pred, max(CASE WHEN n12 > 0 THEN e END) OVER (PARTITION BY {keys} ORDER BY e ROWS BETWEEN {cfg.rho - 1} PRECEDING AND CURRENT ROW) AS last_found FROM {pred_source}),
    judged AS (SELECT *, {error_of(cfg, 'corr', 'pred')} AS err FROM predicted),
    rawed AS (SELECT *, {raw_of(cfg, 'err', 'pop', 'n')} AS raw FROM judged),
    scored AS (SELECT * FROM (SELECT *, {score} AS score FROM rawed) WHERE last_found IS NOT NULL)"""


def ranking(cfg: DetectorConfig, keys: str = "t1, t2") -> str:
    """CTE ranked: scored with its rank, the first k."""
    return f"ranked AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY e ORDER BY round(score, 9) DESC, {keys}) AS rank FROM scored) WHERE rank <= {cfg.k})"


def detector(stream: str | tuple[str, str], cfg: DetectorConfig) -> str:
    """All CTEs up to ``ranked``, to start a text with."""
    return "WITH " + ",".join([base(stream, cfg), seeds(cfg), pairs(cfg), history(cfg), ranking(cfg)])


RANKING_OUT = "SELECT e, CAST(rank AS INTEGER) AS rank, t1, t2, n12, round(corr, 9) AS corr, round(pred, 9) AS pred, round(score, 6) AS score FROM ranked"
