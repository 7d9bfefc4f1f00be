"""Benchmark decontamination: documents that hold a passage within an edit distance of an item.

Texts are sequences of words (hashed, A-Z lower-cased). An item of n words leaks into a document
when some stretch of the document is within ``share * n`` word edits of the item.

Windows of an item's size are compared by an embedding that turns edit distance into Hamming
distance: a random walk copies the current word to the output and moves on, or stays, by a random
bit of (step, word); two walks with the same bits fall into step again after an edit. Repeated
draws of a few output places are the hash functions of a bit-sampling LSH, each with a table of all items of that length.
A window's hashes are looked up there; the items in its buckets are its candidates, which the exact edit distance then verifies.
How often a hash agrees at the largest distance allowed is measured on edited copies of random words for the item's length,
and repetitions follow from the worst copy and the target recall; where they would be more than
``MOST_REPEATS``, or the item is longer than ``LONGEST_MEASURED``, every window that can match goes to the exact
distance.

Only windows that can match at all are embedded. Cut into one piece more than the edits allowed,
an item keeps at least one piece whole, so every match holds a piece's first words at a known
offset (as many words as the item's shortest piece has, ``PIECE`` at most); and it holds all words
of the item but the edited ones. Both tests lose no match. A window is hashed on until its buckets have named all
items that can match it, or the repetitions end.

The items are a table of bounded size a block: they are gathered in blocks of ``BLOCK_BYTES`` of
text, each shipped to all tasks, as many blocks as the table needs.

Defined results: null texts hold nothing; items without a word take no part, and items too short
for an edit are held by texts that have them word for word; items that repeat an item_id count as one item each and report under that id.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.llm.common import ship, worker_of
from tagsurge.llm.near_dup import _mix, word_hashes

BLOCK_BYTES = 32 << 20
PIECE = 4
STRETCH = 3
MOST_REPEATS = 512
LONGEST_MEASURED = 160
_PAD = np.uint64(0)


def repetitions(target: float, agreement: float) -> int:
    """How many hash functions reach the target recall where each agrees this often."""
    if agreement >= 1:
        return 1
    return max(1, int(np.ceil(np.log(1 - target) / np.log(1 - agreement)))) if agreement > 0 else MOST_REPEATS + 1


def walk(words: np.ndarray, lengths: np.ndarray, steps: int, seeds: np.ndarray, places: np.ndarray) -> np.ndarray:
    """Hashes of sampled places of the random walks: (repetition, window).

    ``words`` is (window, longest length), ``places`` (repetition, place) with step numbers.
    """
    w, r = len(words), len(seeds)
    at = np.zeros((r, w), np.int64)
    rows = np.arange(w)[None, :]
    out = np.full((r, w), 1469598103934665603, np.uint64)
    padded = np.concatenate((words, np.zeros((w, 1), np.uint64)), 1)
    for step in range(steps):
        now = np.where(at < lengths[None, :], padded[rows, np.minimum(at, words.shape[1])], _PAD)
        picked = (places == step).any(1)
        if picked.any():
            out[picked] = _mix((out[picked] ^ now[picked]) * np.uint64(1099511628211))
        bit = _mix(now + seeds[:, None] * np.uint64(2 * step + 1)) >> np.uint64(63)
        at += bit.astype(np.int64)
    return out


@cache
def measured_agreement(n: int, limit: int, sampled: int, copies: int = 24, trials: int = 128, seed: int = 11) -> float:
    """Least share of hash functions, over edited copies of random words, on which some window agrees.

    Copies have ``limit`` edits: substitutions spread evenly or at random, insertions and deletions, or all three.
    """
    rng = np.random.default_rng(seed)
    seeds = rng.integers(1, 1 << 63, trials, dtype=np.uint64) | np.uint64(1)
    places = (rng.random((trials, sampled)) * STRETCH * n).astype(np.int64)
    item = rng.integers(1, 1 << 63, n, dtype=np.uint64)
    own = walk(item[None, :], np.array([n]), STRETCH * n, seeds, places)
    starts = np.arange(2 * limit + 1)
    least = 1.0
    for c in range(copies):
        copy = item.tolist()
        for e in range(limit):
            at = (2 * e + 1) * n // (2 * limit) if c % 4 == 0 else int(rng.integers(len(copy)))
            kind = (0, 0, 1 + int(rng.integers(2)), int(rng.integers(3)))[c % 4]
            copy[at : at + (kind != 1)] = [] if kind == 2 else [int(rng.integers(1, 1 << 63))]
        around = [rng.integers(1, 1 << 63, size, dtype=np.uint64) for size in (limit, n + limit)]
        text = np.concatenate((around[0], np.array(copy, np.uint64), around[1]))
        windows = text[starts[:, None] + np.arange(n)[None, :]]
        met = walk(windows, np.full(len(starts), n), STRETCH * n, seeds, places) == own
        least = min(least, float(met.any(1).mean()))
    return least


def edits_within(item: np.ndarray, text: np.ndarray) -> tuple[int, int]:
    """Fewest word edits that turn the item into some stretch of the text, and where that stretch ends."""
    steps = np.arange(len(text) + 1)
    row = np.zeros(len(text) + 1, np.int64)
    for word in item:
        new = np.empty_like(row)
        new[0] = row[0] + 1
        new[1:] = np.minimum(row[1:] + 1, row[:-1] + (text != word))
        row = np.minimum.accumulate(new - steps) + steps
    end = int(row.argmin())
    return int(row[end]), end


@dataclass
class ItemIndex:
    """Items, their pieces and the LSH's random choices; built once a block of items."""

    ids: list[int]
    words: list[np.ndarray]
    share: float
    sampled: int
    recall: float
    seed: int = 3
    tables: dict[int, dict[int, list[tuple[int, int]]]] = field(default_factory=dict)

    def __post_init__(self):
        self.limits = [int(self.share * len(w)) for w in self.words]
        for k, w in enumerate(self.words):
            pieces = self.limits[k] + 1
            size = min(PIECE, len(w) // pieces)
            table = self.tables.setdefault(size, {})
            for p in range(pieces):
                at = p * len(w) // pieces
                table.setdefault(int(self.grams(w[at : at + size], size)[0]), []).append((k, at))
        self.sorted = {size: np.array(sorted(table), np.uint64) for size, table in self.tables.items()}
        self.bits = {size: np.zeros(1 << 22, bool) for size in self.tables}
        for size, grams in self.sorted.items():
            self.bits[size][(grams >> np.uint64(42)).astype(np.int64)] = True
        rng = np.random.default_rng(self.seed)
        self.repeats = {n: self._repeats(n) for n in {len(w) for w in self.words}}
        most = max(self.repeats.values(), default=0)
        self.seeds = rng.integers(1, 1 << 63, most, dtype=np.uint64) | np.uint64(1)
        self.draws = rng.random((most, self.sampled))
        self.of_length: dict[int, list[int]] = {}
        for k, w in enumerate(self.words):
            self.of_length.setdefault(len(w), []).append(k)
        self.buckets: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def _repeats(self, n: int) -> int:
        """Hash functions for items of n words; 0 where candidates go to the exact distance at once."""
        limit = int(self.share * n)
        if limit == 0:
            return 1
        if n > LONGEST_MEASURED:
            return 0
        found = repetitions(self.recall, measured_agreement(n, limit, self.sampled))
        return found if found <= MOST_REPEATS else 0

    @staticmethod
    def grams(words: np.ndarray, size: int = PIECE) -> np.ndarray:
        n = len(words) - size + 1
        h = np.full(max(0, n), np.uint64(size), np.uint64)
        for k in range(size if n > 0 else 0):
            h = _mix(h * np.uint64(0xD6E8FEB86659FD93) + words[k : k + n])
        return h

    def _hashes(self, n: int, windows: np.ndarray, lengths: np.ndarray, functions: slice) -> np.ndarray:
        places = (self.draws[functions] * STRETCH * n).astype(np.int64)
        return walk(windows, lengths, STRETCH * n, self.seeds[functions], places)

    def _tables(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """For each hash function of items of n words their hashes in order, and the item of each. Made when first asked for."""
        if n not in self.buckets:
            items = np.array(self.of_length[n])
            found = self._hashes(n, np.stack([self.words[k] for k in items]), np.full(len(items), n), slice(0, self.repeats[n]))
            order = np.argsort(found, 1, kind="stable")
            self.buckets[n] = (np.take_along_axis(found, order, 1), items[order])
        return self.buckets[n]

    def _able(self, words: np.ndarray) -> dict[int, set[tuple[int, int]]]:
        """By length the (item, start) that hold a piece of the item in its place and enough of its words around."""
        out: dict[int, set[tuple[int, int]]] = {}
        for size, table in self.tables.items():
            grams = self.grams(words, size)
            near = np.flatnonzero(self.bits[size][(grams >> np.uint64(42)).astype(np.int64)])
            near = near[np.isin(grams[near], self.sorted[size])] if len(near) else near
            for p in near.tolist():
                for k, offset in table[int(grams[p])]:
                    out.setdefault(len(self.words[k]), set()).add((k, p - offset))
        for n, pairs in out.items():
            limit = self.limits[next(iter(pairs))[0]]
            out[n] = {(k, start) for k, start in pairs if limit == 0 or np.isin(self.words[k], words[max(0, start - limit) : max(0, start + n + limit)]).sum() >= n - limit}
        return out

    def _candidates(self, words: np.ndarray, n: int, pairs: set[tuple[int, int]]) -> Iterator[tuple[int, int]]:
        """Of the (item, start) that can match those with a window whose bucket has the item."""
        repeats = self.repeats[n]
        if not repeats:
            yield from sorted(pairs)
            return
        limit = int(self.share * n)
        waiting: dict[int, dict[int, list[int]]] = {}
        for k, start in sorted(pairs):
            for at in range(max(0, start - limit), max(0, min(start + limit, len(words) - 1)) + 1):
                waiting.setdefault(at, {}).setdefault(k, []).append(start)
        padded = np.concatenate((words, np.zeros(n, np.uint64)))
        hashes, items = self._tables(n)
        done: set[tuple[int, int]] = set()
        first, size = 0, 8
        while first < repeats and waiting:
            starts = np.array(sorted(waiting))
            functions = slice(first, min(repeats, first + size))
            found = self._hashes(n, padded[starts[:, None] + np.arange(n)[None, :]], np.minimum(n, len(words) - starts), functions)
            for r, row in enumerate(found, first):
                lo, hi = np.searchsorted(hashes[r], row), np.searchsorted(hashes[r], row, "right")
                for w in np.flatnonzero(hi > lo).tolist():
                    for k in items[r, lo[w] : hi[w]].tolist():
                        for start in waiting.get(int(starts[w]), {}).get(k, ()):
                            if (k, start) not in done:
                                done.add((k, start))
                                yield k, start
            waiting = {at: left for at, asked in waiting.items() if (left := {k: rest for k, of in asked.items() if (rest := [s for s in of if (k, s) not in done])})}
            first, size = first + size, 2 * size

    def leaks(self, text: str | None) -> list[tuple[int, int, int, int]]:
        """(item id, edits, item words, word at which the stretch ends) of every item the text holds."""
        words = word_hashes(text)
        best: dict[int, tuple[int, int]] = {}
        for n, pairs in sorted(self._able(words).items()):
            for k, start in self._candidates(words, n, pairs):
                limit = self.limits[k]
                lo = max(0, start - limit)
                edits, end = edits_within(self.words[k], words[lo : max(lo, start + n + limit)])
                if edits <= limit and (k not in best or (edits, lo + end) < best[k]):
                    best[k] = (edits, lo + end)
        return [(self.ids[k], e, len(self.words[k]), end) for k, (e, end) in sorted(best.items())]


def item_blocks(items: DataFrame, share: float, sampled: int, recall: float, key: str = "item_id", text: str = "text") -> Iterator[ItemIndex]:
    """Indexes over blocks of items, each of a checked size."""
    usable = items.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(F.col(key).cast("bigint").alias("i"), F.col(text).alias("t"))
    total = usable.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0))).first()[0]
    blocks = max(1, -(-total // BLOCK_BYTES))
    for b in range(blocks):
        rows = usable.where(F.pmod(F.xxhash64("i", "t"), F.lit(blocks)) == b).distinct().orderBy("i", "t").collect()
        known = [(r["i"], w) for r in rows if len(w := word_hashes(r["t"]))]
        yield ItemIndex([i for i, _ in known], [w for _, w in known], share, sampled, recall)


def leaked_items(docs: DataFrame, items: DataFrame, share: float = 0.2, sampled: int = 6, recall: float = 0.9999, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, item_id, edits, item_words, end_word): one row a document and item found in it."""
    spark = docs.sparkSession
    ship(spark)
    found = None
    for index in item_blocks(items, share, sampled, recall):
        shared = spark.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            worker_of("decontaminate")
            index = shared.value
            for batch in batches:
                rows = [(doc, *leak) for doc, t in zip(*(batch.column(k).to_pylist() for k in (0, 1)), strict=True) for leak in index.leaks(t)]
                cols = list(zip(*rows, strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(cols, [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64()], strict=True)], names=[key, "item_id", "edits", "item_words", "end_word"])

        part = docs.select(F.col(key).cast("bigint").alias(key), text).mapInArrow(run, f"`{key}` bigint, item_id bigint, edits int, item_words int, end_word bigint")
        found = part if found is None else found.unionAll(part)
    return found


def without_leaks(docs: DataFrame, items: DataFrame, share: float = 0.2, sampled: int = 6, recall: float = 0.9999, text: str = "text") -> DataFrame:
    """The documents that hold no item; their columns as they are."""
    spark = docs.sparkSession
    ship(spark)
    at = docs.columns.index(text)
    clean = docs
    for index in item_blocks(items, share, sampled, recall):
        shared = spark.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            worker_of("decontaminate")
            index = shared.value
            for batch in batches:
                yield batch.filter(pa.array([not index.leaks(t) for t in batch.column(at).to_pylist()], pa.bool_()))

        clean = clean.mapInArrow(run, docs.schema)
    return clean
