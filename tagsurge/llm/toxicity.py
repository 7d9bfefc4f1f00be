"""Toxicity severity by cumulative-link ordinal regression over sparse word features.

One weight a word is shared by all ordered thresholds: P(severity >= g) = sigmoid(score - cut_g),
with cut_1 <= cut_2 <= ...; the expected severity is the sum of these probabilities. A text's
features are the distinct lower-cased letter words of its whole length that the model knows.

Training uses a bounded sample of labelled documents (``sample`` rows of each class in expectation,
by a hash of their ids, of texts of up to ``longest`` bytes), so what reaches the driver is bounded. Where labels are only 0/1, grades above 0 come from how many known marker
words a toxic text holds (a marker: a word far more frequent among toxic texts), so that grade 2
is a text with several. Weights are fitted by accelerated proximal gradient steps with an L1 term,
which leaves words without evidence at exactly zero; the decision bound is set on kept-out rows.

Defined results: a null text or one without known words has the base severity and is kept; with
no labelled toxic text nothing is rejected.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.llm.common import ship, worker_of

_WORDS = re.compile(r"[^\W\d_]+")


@dataclass(frozen=True)
class ToxicityConfig:
    sample: int = 1500
    longest: int = 1 << 17
    least_docs: int = 4
    l1: float = 2e-3
    steps: int = 300
    severe_markers: int = 2
    precision: float = 0.97
    seed: int = 11


def words_of(text: str | None) -> set[str]:
    return set(_WORDS.findall(text.lower())) if text else set()


def sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class OrdinalModel:
    weights: dict[str, float]
    cuts: np.ndarray
    bound: float

    def score(self, text: str | None) -> float:
        known = self.weights
        return sum([known[w] for w in words_of(text) & known.keys()]) if known else 0.0

    def grades(self, score: np.ndarray) -> np.ndarray:
        """P(severity >= g) for g = 1.. as columns."""
        return sigmoid(np.asarray(score)[:, None] - self.cuts[None, :])

    def expected(self, score: np.ndarray) -> np.ndarray:
        return self.grades(score).sum(1)


def fit_ordinal(texts: list[str], grades: list[int], config: ToxicityConfig = ToxicityConfig(), stand_for: list[float] | None = None) -> OrdinalModel:
    """Fit on texts with grades 0..G; one row in five is kept out to set the bound.

    ``stand_for``: how many rows of the labelled table each text stands for, one where not given. The bound's precision is the table's.
    """
    top = max(grades, default=0)
    if top < 1 or min(grades) > 0:
        return OrdinalModel({}, np.full(max(top, 1), 5.0), np.inf)
    sets = [words_of(t) for t in texts]
    y = np.array(grades)
    rng = np.random.default_rng(config.seed)
    held = np.zeros(len(y), bool)
    if len(y) >= 100:
        held[rng.permutation(len(y))[: len(y) // 5]] = True
    seen = Counter(w for k, s in enumerate(sets) if not held[k] for w in s)
    vocabulary = {w: k for k, w in enumerate(sorted(w for w, n in seen.items() if n >= config.least_docs))}
    rows, cols = [], []
    for k, s in enumerate(sets):
        known = [vocabulary[w] for w in s if w in vocabulary]
        rows += [k] * len(known)
        cols += known
    rows, cols = np.array(rows, np.int64), np.array(cols, np.int64)
    live = ~held[rows]
    r, c = rows[live], cols[live]
    n, v = len(y), len(vocabulary)
    reach = np.stack([(y >= g).astype(float) for g in range(1, top + 1)], 1)
    fit = ~held
    cuts = np.sort(-np.log(reach[fit].mean(0).clip(1e-4, 1 - 1e-4) / (1 - reach[fit].mean(0).clip(1e-4, 1 - 1e-4))))
    w = np.zeros(v)
    look, last, t = w.copy(), w.copy(), 1.0
    # A bound of the loss's curvature by power iteration on the feature matrix.
    x = rng.random(v) + 1e-9
    for _ in range(12):
        x = np.bincount(c, np.bincount(r, x[c], n)[r], v)
        scale = np.linalg.norm(x) or 1.0
        x /= scale
    step = fit.sum() / (0.25 * top * scale + 1e-9)
    for _ in range(config.steps):
        z = np.bincount(r, look[c], n)
        gap = (sigmoid(z[:, None] - cuts[None, :]) - reach) * fit[:, None]
        grad = np.bincount(c, gap.sum(1)[r], v) / fit.sum()
        new = look - step * grad
        new = np.sign(new) * np.maximum(np.abs(new) - step * config.l1, 0)
        after = (1 + np.sqrt(1 + 4 * t * t)) / 2
        look = new + (t - 1) / after * (new - last)
        last, t = new, after
        cuts = np.maximum.accumulate(cuts + 2.0 * gap.sum(0) / fit.sum())
    names = list(vocabulary)
    model = OrdinalModel({names[k]: float(last[k]) for k in np.flatnonzero(last)}, cuts, np.inf)
    use = held if held.any() else fit
    z = np.bincount(rows, last[cols], n)[use] if v else np.zeros(use.sum())
    severity, bad = model.expected(z), y[use] > 0
    order = np.argsort(-severity, kind="stable")
    weight = (np.ones(n) if stand_for is None else np.array(stand_for, float))[use][order]
    right = np.cumsum(bad[order] * weight) / np.cumsum(weight)
    # The lowest severity down to which flagged rows are still as precise as asked, at the end of a tie.
    ends = np.append(severity[order][1:] < severity[order][:-1] - 1e-9, True)
    base = float(model.expected(np.zeros(1))[0])
    good = np.flatnonzero((right >= config.precision) & ends & (severity[order] > base + 1e-6))
    if len(good):
        lowest = severity[order][good[-1]]
        below = severity[order][good[-1] + 1] if good[-1] + 1 < len(order) else base
        model.bound = float((lowest + max(below, base)) / 2)
    return model


def graded(texts: list[str], toxic: list[int], config: ToxicityConfig = ToxicityConfig()) -> list[int]:
    """Grades 0, 1, 2 from 0/1 labels: 2 where a toxic text holds several words that mark toxic texts."""
    sets = [words_of(t) for t in texts]
    bad = [k for k, x in enumerate(toxic) if x]
    in_bad, in_all = Counter(w for k in bad for w in sets[k]), Counter(w for s in sets for w in s)
    share = len(bad) / max(1, len(texts))
    markers = {w for w, n in in_bad.items() if n >= config.least_docs and n / in_all[w] > min(0.9, share + 0.6 * (1 - share))}
    return [0 if not x else 2 if len(sets[k] & markers) >= config.severe_markers else 1 for k, x in enumerate(toxic)]


def fit_toxicity(docs: DataFrame, labels: DataFrame, config: ToxicityConfig = ToxicityConfig(), key: str = "doc_id", text: str = "text", label: str = "toxic") -> OrdinalModel:
    """Fit on a bounded sample of labelled documents, ``sample`` rows of each class in expectation."""
    marks = labels.where(F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(F.col(key).alias("k")).agg(F.max(F.col(label)).cast("int").alias("y"))
    counts = {r["y"]: r["count"] for r in marks.groupBy("y").count().collect()}
    share = {y: min(1.0, config.sample / n) for y, n in counts.items()}
    draw = F.pmod(F.xxhash64(F.col("k"), F.lit(config.seed)), F.lit(1 << 30))
    chosen = F.lit(False)
    for y in counts:
        chosen = chosen | ((F.col("y") == y) & (draw < int((1 << 30) * share[y])))
    sample = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).where(F.octet_length("t") <= config.longest).join(F.broadcast(marks.where(chosen)), "k").toPandas().sort_values(["k", "t"])
    texts, toxic = sample["t"].tolist(), sample["y"].tolist()
    return fit_ordinal(texts, graded(texts, toxic, config), config, [1 / share[y] for y in toxic])


def score_toxicity(docs: DataFrame, model: OrdinalModel, text: str = "text") -> DataFrame:
    """All columns of ``docs`` with severity (expected grade), p_toxic (grade 1 or more) and toxic (over the bound)."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    added = ("severity", "p_toxic", "toxic")
    keep = [c for c in docs.columns if c not in added]
    kept = docs.select(*keep)
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("toxicity")
        m = shared.value
        for batch in batches:
            z = np.array([m.score(t) for t in batch.column(keep.index(text)).to_pylist()], float)
            chance = m.grades(z)
            severity = chance.sum(1)
            yield pa.RecordBatch.from_arrays(
                [*[batch.column(k) for k in range(len(keep))], pa.array(severity), pa.array(chance[:, 0]), pa.array(severity >= m.bound)], names=[*keep, *added]
            )

    return kept.mapInArrow(run, f"{kinds}, severity double, p_toxic double, toxic boolean")


def without_toxic(docs: DataFrame, model: OrdinalModel, text: str = "text") -> DataFrame:
    """The documents that the model keeps; their columns as they are."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    at = docs.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("toxicity")
        m = shared.value
        for batch in batches:
            severity = m.expected(np.array([m.score(t) for t in batch.column(at).to_pylist()], float))
            yield batch.filter(pa.array(severity < m.bound))

    return docs.mapInArrow(run, docs.schema)
