"""The detector for SQL users: temp views, a pair-making table function, and the method as one statement."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from tagsurge.config import DetectorConfig


@udtf(returnType="t1: string, t2: string")
class TagPairs:
    """tag_pairs(tags): all pairs of an array, for SQL text; the engine itself uses built-in functions."""

    def eval(self, tags: list):
        names = sorted({t for t in tags or [] if t is not None})
        for i, a in enumerate(names):
            for b in names[i + 1 :]:
                yield a, b


def forecast_udf(weights: list[float]):
    """A pandas aggregate of (time, value), for tests of the closed form."""

    @pandas_udf("double")
    def smoothed(times: pd.Series, values: pd.Series) -> float:
        newest = values.iloc[times.argsort().to_numpy()[::-1]].tolist()[: len(weights)]
        return float(sum(v * w for v, w in zip(newest, weights, strict=False)))

    return smoothed


def register_functions(spark: SparkSession) -> None:
    spark.udtf.register("tag_pairs", TagPairs)


_STATEMENT = """
WITH dealt AS (SELECT doc, tags, explode(sequence(floor(unix_seconds(ts) / {step}), floor((unix_seconds(ts) + {window}) / {step}) - 1)) AS e FROM {view}
    WHERE floor(unix_seconds(ts) / {step}) <= floor((unix_seconds(ts) + {window}) / {step}) - 1),
dt AS (SELECT e, doc, explode(array_distinct(array_compact(tags))) AS tag FROM dealt),
sizes AS (SELECT e, count(*) AS n FROM dealt GROUP BY e),
q AS (SELECT e, tag, count(*) AS c FROM dt GROUP BY e, tag HAVING count(*) > :min_docs),
seeds AS (SELECT e, tag, c, {is_seed} AS is_seed FROM q),
kept AS (SELECT dt.e, doc, dt.tag, c, is_seed FROM dt JOIN seeds s ON s.e = dt.e AND s.tag = dt.tag),
pairs AS (SELECT a.e, a.tag AS t1, b.tag AS t2, count(*) AS n12, max(a.c) AS c1, max(b.c) AS c2
    FROM kept a JOIN kept b ON a.e = b.e AND a.doc = b.doc AND a.tag < b.tag AND (a.is_seed OR b.is_seed) GROUP BY a.e, a.tag, b.tag HAVING count(*) > :min_docs)
SELECT pairs.*, sizes.n, {corr} AS corr, n12 / n AS pop FROM pairs JOIN sizes ON sizes.e = pairs.e
"""
_CORRELATIONS = {"product": "n12 / (c1 + c2 - n12) * (n12 / n)", "jaccard": "n12 / (c1 + c2 - n12)", "support": "n12 / n"}


def _seed_rule(cfg: DetectorConfig) -> str:
    if cfg.seed_mode == "all" or cfg.seed_mode == "popularity" and cfg.seed_count is None and cfg.seed_percent >= 100:
        return "true"
    if cfg.seed_mode != "popularity":
        raise ValueError(f"the SQL statement has seeds by popularity or all tags, not {cfg.seed_mode}")
    bound = cfg.seed_count if cfg.seed_count is not None else f"floor((count(*) OVER (PARTITION BY e) * {cfg.seed_percent} + 99) / 100)"
    return f"row_number() OVER (PARTITION BY e ORDER BY c DESC, tag) <= {bound}"


def pairs_sql(spark: SparkSession, tagged: DataFrame, cfg: DetectorConfig, view: str = "tagsurge_tagged") -> DataFrame:
    """Pair statistics by the statement above, over a temp view; any window, correlation, and seeds by popularity."""
    tagged.createOrReplaceTempView(view)
    return spark.sql(_STATEMENT.format(step=cfg.step, window=cfg.window, view=view, is_seed=_seed_rule(cfg), corr=_CORRELATIONS[cfg.corr_kind]), args={"min_docs": cfg.min_docs})


def detect_sql(spark: SparkSession, tagged: DataFrame, cfg: DetectorConfig) -> DataFrame:
    from tagsurge.operators.detect import top_topics
    from tagsurge.operators.history import densify_history, score_history
    from tagsurge.operators.windows import evaluation_calendar, window_sizes

    calendar = evaluation_calendar(window_sizes(tagged, cfg))
    return top_topics(score_history(densify_history(pairs_sql(spark, tagged, cfg), calendar, cfg.rho), cfg), cfg.k, warmup=cfg.warmup)
