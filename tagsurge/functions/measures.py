"""Column functions: correlation, popularity, forecast, error and score of a topic."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def correlation(n12: Column, c1: Column, c2: Column, n: Column, kind: str = "product") -> Column:
    """Local importance (overlap by union) times global importance (overlap by window), or one of them."""
    jaccard, support = n12 / (c1 + c2 - n12), n12 / n
    if kind == "product":
        return jaccard * support
    if kind == "jaccard":
        return jaccard
    if kind == "support":
        return support
    raise ValueError(f"unknown correlation {kind}")


def popularity(n12: Column, n: Column) -> Column:
    return n12 / n


def forecast(lags: list[Column], weights: list[float]) -> Column:
    """Exponential smoothing in closed form: the newest value first; added up in a fixed order."""
    out = lags[0] * F.lit(weights[0])
    for value, weight in zip(lags[1:], weights[1:], strict=True):
        out = out + value * F.lit(weight)
    return out


def prediction_error(value: Column, predicted: Column, kind: str = "relative") -> Column:
    """What the value exceeds its forecast by; relative to the value unless absolute. 0 for no value."""
    gap = value - predicted
    return F.when(value > 0, gap / value if kind == "relative" else gap).otherwise(F.lit(0.0))


def raw_score(error: Column, pop: Column, n: Column, kind: str = "log") -> Column:
    """Error weighed by popularity; only a positive error scores. A pair in every document counts as in all but half a one."""
    if kind == "log":
        capped = F.when(pop >= 1, 1 - 1 / (2 * n)).otherwise(pop)
        weighed = error / F.abs(F.log(capped))
    elif kind == "linear":
        weighed = error * pop
    elif kind == "none":
        weighed = error
    else:
        raise ValueError(f"unknown popularity factor {kind}")
    return F.when((error > 0) & (pop > 0), weighed).otherwise(F.lit(0.0))


def penalty(distance: Column, decay: float) -> Column:
    return F.exp(-F.lit(decay) * distance)


def half_life(decay: float) -> float:
    return math.log(2) / decay


def overturn_ratio(error_ratio: float, popularity_of_stronger: float, kind: str = "log") -> float:
    """The popularity ratio at which the topic with the smaller error overtakes the other."""
    if kind == "linear":
        return error_ratio
    return popularity_of_stronger ** -(1 - 1 / error_ratio)
