"""Histories of pairs and what they predict.

A pair's rows are made dense around the evaluations where it was found only: it stays for rho
evaluations after it was last found, with zeros, and is gone after that. A pair found again later
starts from zeros, which is what its stored values would be, so no state need be carried: all
evaluations are computed together from rows in reach.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tagsurge.config import DetectorConfig
from tagsurge.functions.measures import forecast, prediction_error, raw_score


def densify_history(pairs: DataFrame, calendar: DataFrame, rho: int, keys: tuple[str, ...] = ("t1", "t2"), values: tuple[str, ...] = ("n12", "corr", "pop")) -> DataFrame:
    """(e, keys, values, n, last_found): a row for each evaluation in which the topic is stored.

    ``calendar`` (e, n) bounds the evaluations; values are 0 where the topic was not found.
    """
    late = pairs.select(*keys, F.col("e").alias("f"), *values, F.explode(F.sequence(F.lit(0), F.lit(rho - 1))).alias("j"))
    now = F.col("j") == 0
    kept = [F.coalesce(F.max(F.when(now, F.col(v))), F.lit(0)).alias(v) for v in values]
    dense = late.withColumn("e", F.col("f") + F.col("j")).groupBy(*keys, "e").agg(*kept, F.max("f").alias("last_found"))
    return dense.join(calendar, "e")


class Past:
    """Values of a topic some evaluations ago, 0 where it was not stored."""

    def __init__(self, keys: tuple[str, ...]):
        self.order = Window.partitionBy(*keys).orderBy("e")

    def ago(self, value: str, k: int) -> Column:
        if k == 0:
            return F.col(value)
        there = F.lag("e", k).over(self.order) == F.col("e") - k
        return F.when(there, F.lag(value, k).over(self.order)).otherwise(F.lit(0.0))

    def lags(self, value: str, first: int, last: int) -> list[Column]:
        return [self.ago(value, k) for k in range(first, last + 1)]


def _carried(dense: DataFrame, cfg: DetectorConfig, keys: tuple[str, ...]) -> DataFrame:
    """Forecast over all values since the topic was last new; forgetting starts with its removal."""
    found = dense.where(F.col("corr") > 0).select(*keys, "e", "corr")
    order = Window.partitionBy(*keys).orderBy("e")
    fresh = F.coalesce((F.col("e") - F.lag("e").over(order) > cfg.rho).cast("int"), F.lit(1))
    told = found.withColumn("episode", F.sum(fresh).over(order))
    past = Window.partitionBy(*keys, "episode").orderBy("e").rowsBetween(Window.unboundedPreceding, -1)
    told = told.withColumn("before", F.collect_list(F.struct("e", "corr")).over(past))
    weight = lambda x: F.lit(cfg.alpha) * F.pow(F.lit(1 - cfg.alpha), (F.col("e") - x["e"] - 1).cast("double"))
    told = told.withColumn("pred", F.aggregate("before", F.lit(0.0), lambda s, x: s + weight(x) * x["corr"]))
    return dense.join(told.select(*keys, "e", "pred"), [*keys, "e"], "left").withColumn("pred", F.coalesce("pred", F.lit(0.0)))


def score_history(dense: DataFrame, cfg: DetectorConfig, keys: tuple[str, ...] = ("t1", "t2")) -> DataFrame:
    """Adds pred, err, raw and score to a dense history.

    raw: score of this evaluation alone. score: the greatest of the damped raw scores of this and
    the rho evaluations before it (``smooth`` on); raw itself otherwise.
    """
    past, damp = Past(keys), cfg.damping()
    if cfg.history_mode == "carried":
        rows = _carried(dense, cfg, keys)
    else:
        rows = dense.withColumn("pred", forecast(past.lags("corr", 1, cfg.rho), cfg.weights()))
    rows = rows.withColumn("err", prediction_error(F.col("corr"), F.col("pred"), cfg.error_kind))
    rows = rows.withColumn("raw", raw_score(F.col("err"), F.col("pop"), F.col("n"), cfg.pop_kind))
    if cfg.smooth in ("off", "literal"):
        # As printed the maximum runs over terms of the current evaluation only: its own is the greatest.
        return rows.withColumn("score", F.col("raw"))
    if cfg.history_mode in ("stored", "carried"):
        terms = [past.ago("raw", k) * F.lit(damp[k]) for k in range(cfg.rho + 1)]
    else:
        terms = []
        for k in range(cfg.rho + 1):
            if cfg.history_mode == "single_forecast":
                pred = F.col("pred")
            elif k == cfg.rho:
                continue  # the oldest stored value has nothing to be predicted from
            else:
                left = cfg.rho - k
                weights = [cfg.alpha * (1 - cfg.alpha) ** j for j in range(left)]
                if cfg.start == "oldest":
                    weights[-1] = (1 - cfg.alpha) ** (left - 1)
                pred = forecast(past.lags("corr", k + 1, cfg.rho), weights)
            rows = rows.withColumns({f"_v{k}": past.ago("corr", k), f"_p{k}": past.ago("pop", k), f"_n{k}": past.ago("n", k), f"_f{k}": pred})
            error = prediction_error(F.col(f"_v{k}"), F.col(f"_f{k}"), cfg.error_kind)
            terms.append(raw_score(error, F.col(f"_p{k}"), F.col(f"_n{k}"), cfg.pop_kind) * F.lit(damp[k]))
    scored = rows.withColumn("score", F.greatest(*terms) if len(terms) > 1 else terms[0])
    return scored.drop(*[c for c in scored.columns if c.startswith("_")])


def explain_topic(scored: DataFrame, t1: str, t2: str, cfg: DetectorConfig) -> DataFrame:
    """(e, raw, score, trace, winner): each damped past value of one pair, newest first, and which won."""
    past = Past(("t1", "t2"))
    damp = cfg.damping()
    rows = scored.where((F.col("t1") == t1) & (F.col("t2") == t2))
    terms = F.array(*[F.round(past.ago("raw", k) * F.lit(damp[k]), 6) for k in range(cfg.rho + 1)])
    return rows.withColumn("trace", terms).select("e", "raw", "score", "trace", (F.array_position("trace", F.array_max("trace")) - 1).alias("winner"))
