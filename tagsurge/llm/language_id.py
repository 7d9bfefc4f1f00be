"""Language identification: averaged hashed subword embeddings under a linear softmax.

Features are the UTF-8 byte n-grams of lower-cased words with word borders, hashed to buckets.
A text's vector is the mean of its n-grams' embeddings; embeddings and the output layer are learned
together by stochastic gradient descent in numpy. As both are linear, prediction needs one small
table of logits a bucket, applied to whole texts by array operations.

Training uses a bounded sample (``per_language`` documents a language in expectation, chosen by a
hash of their ids, of texts of up to ``longest`` bytes); part of it is kept out to fit a softmax temperature and the probability under
which a prediction is rejected. ``held_out`` documents are never seen.

Defined results: a null text or one without a letter is ``und`` with score 0; a table without any
labelled text predicts ``und`` for all.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.llm.common import ship

UNDECIDED = "und"


@dataclass(frozen=True)
class LanguageConfig:
    buckets: int = 1 << 16
    width: int = 16
    grams: tuple[int, ...] = (2, 3, 4)
    per_language: int = 1500
    longest: int = 1 << 17
    epochs: int = 4
    rate: float = 0.5
    target_accuracy: float = 0.99
    seed: int = 7


#: Bytes that part words: everything in ASCII but letters.
_BREAKS = np.array([not (chr(b).isalpha() or b >= 128) for b in range(256)])


def gram_buckets(texts: list[str], config: LanguageConfig) -> tuple[np.ndarray, np.ndarray]:
    """(bucket of every n-gram, text it belongs to). N-grams may start or end at a word border, not span one."""
    raw = "\n".join(["", *[t.lower() for t in texts], ""]).encode("utf-8", "replace")
    data = np.frombuffer(raw, np.uint8)
    sizes = np.array([len(t.lower().encode("utf-8", "replace")) + 1 for t in texts], np.int64)
    owner = np.repeat(np.arange(len(texts), dtype=np.int32), sizes)
    owner = np.concatenate((owner[:1] if len(owner) else np.zeros(1, np.int32), owner))[: len(data)]
    gap = _BREAKS[data]
    letters = np.where(gap, 0x20, data).astype(np.uint32)
    found, whose = [], []
    for n in config.grams:
        m = len(data) - n + 1
        if m <= 0:
            continue
        h = np.full(m, 2166136261 + n, np.uint32)
        inner = np.zeros(m, bool)
        for k in range(n):
            h = (h ^ letters[k : k + m]) * np.uint32(16777619)
            if 0 < k < n - 1:
                inner |= gap[k : k + m]
        inner |= gap[:m] & gap[n - 1 : n - 1 + m]
        keep = np.flatnonzero(~inner)
        h = h[keep]
        h ^= h >> np.uint32(15)
        found.append((h % np.uint32(config.buckets)).astype(np.int32))
        whose.append(owner[np.minimum(keep + (1 if n > 2 else 0), len(owner) - 1)])
    if not found:
        return np.empty(0, np.int32), np.empty(0, np.int32)
    return np.concatenate(found), np.concatenate(whose)


@dataclass
class LanguageModel:
    languages: list[str]
    table: np.ndarray
    bias: np.ndarray
    temperature: float
    reject_below: float
    config: LanguageConfig

    def logits(self, texts: list[str]) -> np.ndarray:
        bucket, owner = gram_buckets(texts, self.config)
        n = np.maximum(np.bincount(owner, minlength=len(texts)), 1)
        out = np.stack([np.bincount(owner, self.table[bucket, c], len(texts)) for c in range(len(self.languages))], 1)
        return out / n[:, None] + self.bias

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and calibrated probability of each whole text; texts go through in bounded runs."""
        names = [UNDECIDED] * len(texts)
        score = np.zeros(len(texts))
        live = [k for k, t in enumerate(texts) if t and any(map(str.isalpha, t))]
        at = 0
        while self.languages and at < len(live):
            stop, size = at, 0
            while stop < len(live) and (stop == at or size + len(texts[live[stop]]) <= 300_000):
                size += len(texts[live[stop]])
                stop += 1
            z = self.logits([texts[k] for k in live[at:stop]]) / self.temperature
            p = np.exp(z - z.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            best = p.argmax(1)
            for row, k in enumerate(live[at:stop]):
                names[k] = self.languages[best[row]]
                score[k] = p[row, best[row]]
            at = stop
        return names, score


def train(texts: list[str], langs: list[str], config: LanguageConfig = LanguageConfig()) -> LanguageModel:
    """Fit by stochastic gradient descent, a document a step; one document in five is kept out for calibration."""
    languages = sorted(set(langs))
    if not languages:
        return LanguageModel([], np.zeros((config.buckets, 0)), np.zeros(0), 1.0, 1.0, config)
    rng = np.random.default_rng(config.seed)
    code = {name: k for k, name in enumerate(languages)}
    target = np.array([code[x] for x in langs])
    docs = []
    for t in texts:
        bucket, _ = gram_buckets([t], config)
        used, counts = np.unique(bucket, return_counts=True)
        docs.append((used, (counts / max(1, len(bucket))).astype(np.float32)))
    order = rng.permutation(len(docs))
    keep_out = set(order[: len(docs) // 5].tolist()) if len(docs) >= 50 else set()
    fit = [k for k in order.tolist() if k not in keep_out and len(docs[k][0])]
    embed = rng.uniform(-1 / config.width, 1 / config.width, (config.buckets, config.width)).astype(np.float32)
    out = np.zeros((len(languages), config.width), np.float32)
    bias = np.zeros(len(languages), np.float32)
    steps, total = 0, max(1, config.epochs * len(fit))
    share = np.bincount(target[fit], minlength=len(languages)) / max(1, len(fit))
    weight = np.sqrt(1 / np.maximum(share * len(languages), 1e-6)).clip(0.2, 5)
    for _ in range(config.epochs):
        for k in rng.permutation(fit):
            rate = config.rate * (1 - steps / total) + 1e-3
            steps += 1
            used, part = docs[k]
            rows = embed[used]
            hidden = part @ rows
            z = out @ hidden + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[target[k]] -= 1
            p *= weight[target[k]]
            back = out.T @ p
            out -= rate * np.outer(p, hidden)
            bias -= 0.1 * rate * p
            # Embedding steps are scaled by each n-gram's share, times the usual fan-in of a text.
            embed[used] = rows - rate * 50 * part[:, None] * back[None, :]
    model = LanguageModel(languages, (embed @ out.T).astype(np.float32), bias, 1.0, 0.0, config)
    held = [k for k in keep_out if len(docs[k][0])]
    if held:
        z = np.stack([docs[k][1] @ model.table[docs[k][0]] + bias for k in held])
        y = target[held]
        best = (np.inf, 1.0)
        for temperature in np.geomspace(0.05, 20, 60):
            s = z / temperature
            s = s - s.max(1, keepdims=True)
            loss = float(np.mean(np.log(np.exp(s).sum(1)) - s[np.arange(len(y)), y]))
            best = min(best, (loss, float(temperature)))
        model.temperature = best[1]
        s = z / model.temperature
        p = np.exp(s - s.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        top = np.argsort(-p.max(1))
        right = np.cumsum(p.argmax(1)[top] == y[top]) / np.arange(1, len(top) + 1)
        good = np.flatnonzero(right >= config.target_accuracy)
        model.reject_below = float(p.max(1)[top][good[-1]]) if len(good) else 1.0
    return model


def fit_languages(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", config: LanguageConfig = LanguageConfig()) -> LanguageModel:
    """Train on a bounded, id-hashed sample of labelled documents: ``per_language`` of each language in expectation."""
    labelled = docs.where(F.col(lang).isNotNull() & (F.octet_length(text) <= config.longest))
    counts = {r[lang]: r["count"] for r in labelled.groupBy(lang).count().collect()}
    if not counts:
        return train([], [], config)
    draw = F.pmod(F.xxhash64(F.col(key), F.lit(config.seed)), F.lit(1 << 30))
    chosen = F.lit(False)
    for name, n in counts.items():
        chosen = chosen | ((F.col(lang) == name) & (draw < int((1 << 30) * min(1.0, config.per_language / n))))
    rows = labelled.where(chosen).select(F.col(key).cast("bigint").alias("k"), F.col(text).alias("t"), F.col(lang).alias("l")).toPandas().sort_values(["k", "t"])
    return train(rows["t"].tolist(), rows["l"].tolist(), config)


def predict_languages(docs: DataFrame, model: LanguageModel, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` columns with lang_pred, score and accepted (score at least the calibrated bound)."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    kept = docs.select(*keep, F.col(text).alias("_text"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.schema.fields if f.name != "_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            names, score = m.predict(batch.column(len(keep)).to_pylist())
            extra = [pa.array(names, pa.string()), pa.array(score), pa.array([n != UNDECIDED and s >= m.reject_below for n, s in zip(names, score, strict=True)], pa.bool_())]
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(len(keep))], *extra], names=[*keep, "lang_pred", "score", "accepted"])

    return kept.mapInArrow(run, f"{kinds}, lang_pred string, score double, accepted boolean")
