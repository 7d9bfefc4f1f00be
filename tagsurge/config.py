"""Settings of a detector run."""

from __future__ import annotations

import math
from dataclasses import dataclass

# Damping per evaluation for slow (news, blogs) and fast (micro-blog) streams.
DECAY_NEWS = 0.38
DECAY_MICROBLOG = 0.2


@dataclass(frozen=True)
class DetectorConfig:
    """What a run of the detector or of the baseline does.

    window, slide: seconds; slide defaults to window (tumbling). min_docs: a tag or pair must occur
    in more documents than this. rho: stored past values. alpha: smoothing weight. decay: damping a
    evaluation. seed_mode: popularity, volatility, mix or all; of the qualified tags either
    seed_percent or seed_count are seeds. corr_kind: product, jaccard, support. error_kind:
    relative, absolute. pop_kind: log, linear, none. history_mode: stored, carried, replay,
    single_forecast. smooth: on, off, literal. start: forecast begins at the oldest stored value or
    at zero. warmup: first evaluations to leave out of rankings.
    """

    window: int = 86_400
    slide: int | None = None
    min_docs: int = 2
    rho: int = 4
    k: int = 20
    alpha: float = 0.5
    decay: float = DECAY_NEWS
    seed_mode: str = "popularity"
    seed_percent: int = 100
    seed_count: int | None = None
    mix_weight: float = 0.5
    corr_kind: str = "product"
    error_kind: str = "relative"
    pop_kind: str = "log"
    history_mode: str = "stored"
    smooth: str = "on"
    start: str = "oldest"
    warmup: int = 0

    def __post_init__(self):
        if self.window <= 0 or self.step <= 0 or self.rho < 1 or self.k < 1 or not 0 < self.alpha <= 1 or self.decay < 0:
            raise ValueError(f"settings out of range: {self}")

    @property
    def step(self) -> int:
        return self.slide or self.window

    @property
    def pane(self) -> int:
        """Seconds of the longest pane of which windows and slides are multiples."""
        return math.gcd(self.window, self.step)

    @property
    def tumbling(self) -> bool:
        return self.window == self.step

    def weights(self) -> list[float]:
        """Forecast weights of the last rho values, the newest first."""
        a, n = self.alpha, self.rho
        out = [a * (1 - a) ** j for j in range(n)]
        if self.start == "oldest":
            out[-1] = (1 - a) ** (n - 1)
        return out

    def damping(self) -> list[float]:
        """Penalty after 0, 1, .. rho evaluations."""
        return [math.exp(-self.decay * d) for d in range(self.rho + 1)]
