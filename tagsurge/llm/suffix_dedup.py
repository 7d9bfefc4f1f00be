"""Removal of long repeated byte strings, by a family of suffix arrays over content-anchored regions.

A window (a string of ``length`` bytes at some place) is a duplicate when it starts anywhere else
too, in the same or another document. Equal windows are brought together as follows.

1. Each window is filed under its anchor: the place inside it whose hash (of ``ANCHOR`` bytes, or a quarter of
   ``length``) is smallest. Equal windows have equal anchors. The windows of one anchor are neighbours; together they are a
   region of at most ``2 * length`` bytes, about one in 77 bytes of text starts a new one.
2. Anchor hashes are counted. A region whose anchor occurs once has no duplicate. Where all regions
   of an anchor are alike, all their windows are duplicates; likewise regions that occur twice. Regions are
   alike when a 128-bit hash of their bytes and extent says so.
3. What is left, different regions around a common anchor (ends of passages, edited copies), is
   compared byte by byte: one copy of each such region goes to a :class:`SuffixFamily`, which gives
   each new batch a suffix array, merge-scans it against the levels it has, and merges levels of
   equal size.
4. Anchors with more than ``HOT_REGIONS`` different regions (a common line in many contexts) are parted first: windows whose
   distances from the anchor fall in one range of ``SLOT`` share a core of bytes, and equal windows have equal cores, so
   regions meet by (anchor, range, hash of the core), and only where another region has that core too. Should
   more than ``HOT_REGIONS`` meet even so, their windows are counted by 128-bit hashes.

Counting is pre-aggregated and joins are plain equi-joins that AQE may split, so no group of copies
meets in one task. Only regions of steps 3 and 4 leave their documents.

Defined results: null text counts as empty; texts shorter than ``length`` bytes lose nothing. Rows
that repeat a document are copies of each other. Windows are judged on the input, whatever else is
removed. ``length`` is 16 to 2**19.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.llm.common import discard, materialise, ship, unused, worker_of

ANCHOR = 48
#: Different regions of one anchor that one task compares; beyond it they are parted by what they share.
HOT_REGIONS = 512
#: Distances from the anchor that are taken together when a hot anchor is parted.
SLOT = 16
BATCH_WINDOWS = 20_000
#: A run of windows in one number: its first window, shifted, and how many.
_SHIFT = 20
_STRETCH = 1 << 19
_RNG = np.random.default_rng(5)
_CODES = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64)
_OTHER_CODES = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64)
_BASES = (0xD1342543DE82EF95, 0xAF251AF3B0F025B5)
_POWERS: dict[int, list[np.ndarray]] = {}
_NO_ID = -(1 << 63)


def _powers(n: int, which: int = 0) -> list[np.ndarray]:
    known = _POWERS.get(which)
    if known is None or len(known[0]) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length())
        bases = (_BASES[which], pow(_BASES[which], -1, 1 << 64))
        known = _POWERS[which] = [np.concatenate((np.ones(1, np.uint64), np.cumprod(np.full(size - 1, b, np.uint64)))) for b in bases]
    return known


def _sums(raw: np.ndarray, which: int = 0) -> np.ndarray:
    """Prefix sums of a polynomial hash: any stretch's hash is a difference of two, scaled."""
    out = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((_CODES, _OTHER_CODES)[which][raw] * _powers(len(raw) + 1, which)[0][: len(raw)], out=out[1:])
    return out


def _stretches(sums: np.ndarray, starts: np.ndarray, lengths: np.ndarray | int, which: int = 0) -> np.ndarray:
    return _mix((sums[starts + lengths] - sums[starts]) * _powers(len(sums), which)[1][starts])


def anchor_width(length: int) -> int:
    if not 16 <= length <= 1 << 19:
        raise ValueError(f"strings of {length} bytes are out of range")
    return min(ANCHOR, length // 4)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    return h ^ (h >> np.uint64(27))


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` neighbours."""
    n = len(x)
    pad = -n % width
    blocks = np.concatenate((x, np.full(pad, np.iinfo(x.dtype).max, x.dtype))).reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, 1).ravel()
    behind = np.minimum.accumulate(blocks[:, ::-1], 1)[:, ::-1].ravel()
    return np.minimum(behind[: n - width + 1], ahead[width - 1 : n])


def regions(data: bytes, length: int) -> tuple[np.ndarray, ...]:
    """(anchor hash, two region hashes, first window, number of windows, anchor's distance from the first window)."""
    width = anchor_width(length)
    out: list[list[np.ndarray]] = [[], [], [], [], [], []]
    for base in range(0, max(0, len(data) - length + 1), _STRETCH):
        raw = np.frombuffer(data, np.uint8, min(len(data) - base, _STRETCH + length - 1), base)
        sums = _sums(raw)
        n = len(raw) - width + 1
        grams = _mix((sums[width:] - sums[:n]) * _powers(len(sums))[1][:n])
        low = np.uint64((1 << 20) - 1)
        packed = (grams & ~low) | np.arange(n, dtype=np.uint64)
        best = _sliding_min(packed, length - width + 1) & low
        first = np.flatnonzero(np.concatenate(([True], best[1:] != best[:-1])))
        many = np.diff(np.append(first, len(best)))
        at = best[first].astype(np.int64)
        off = at - first
        extent = off.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + many.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
        whole = [_mix(_stretches(x, first, many + length - 1, k) + extent).view(np.int64) for k, x in enumerate((sums, _sums(raw, 1)))]
        for column, values in zip(out, (grams[at].view(np.int64), *whole, first + base, many, off), strict=True):
            column.append(values)
    return tuple(np.concatenate(c) if c else np.empty(0, np.int64) for c in out)


class SuffixFamily:
    """Suffix arrays of geometrically growing size over the bytes given so far.

    A level is a text and the places of its windows in the order of their first ``length`` bytes. ``add`` takes a
    text, the places of windows in it and a number for each; it gives them a suffix array, runs it against each level in one merging
    scan, and returns the numbers of all windows, old and new, that have just been seen to occur twice.
    """

    def __init__(self, length: int):
        self.length = length
        self.levels: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

    def _heads(self, text: np.ndarray, places: np.ndarray) -> np.ndarray:
        """The first bytes of the suffixes at these places. All have one length, so stripped zeros change nothing."""
        return np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(text, self.length)[places]).view(f"S{self.length}").ravel()

    def _merged(self, a: tuple, b: tuple) -> tuple[tuple[np.ndarray, np.ndarray, np.ndarray], np.ndarray]:
        """Two levels as one, and the numbers of neighbours that are alike. Both are in order, so a stable sort is one merge."""
        heads = np.concatenate((self._heads(*a[:2]), self._heads(*b[:2])))
        order = np.argsort(heads, kind="stable")
        heads = heads[order]
        text, places, numbers = np.concatenate((a[0], b[0])), np.concatenate((a[1], b[1] + len(a[0])))[order], np.concatenate((a[2], b[2]))[order]
        alike = heads[1:] == heads[:-1]
        return (text, places, numbers), np.concatenate((numbers[1:][alike], numbers[:-1][alike]))

    def add(self, text: np.ndarray, places: np.ndarray, numbers: np.ndarray) -> np.ndarray:
        if not len(places):
            return numbers
        heads = self._heads(text, places)
        order = np.argsort(heads, kind="stable")
        heads = heads[order]
        alike = heads[1:] == heads[:-1]
        new = (text, places[order], numbers[order])
        found = [new[2][1:][alike], new[2][:-1][alike]]
        for at in range(len(self.levels) - 1, -1, -1):
            both, hits = self._merged(self.levels[at], new)
            found.append(hits)
            if at == len(self.levels) - 1 and len(self.levels[at][1]) <= 2 * len(new[1]):
                # Levels of like size become one; the scan against the larger levels goes on with it.
                self.levels.pop()
                new = both
        self.levels.append(new)
        return np.concatenate(found)


def _records(kinds: dict[str, pa.DataType], rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds.values(), strict=True)], names=list(kinds))


def _anchors(docs: DataFrame, length: int) -> DataFrame:
    anchor_width(length)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("suffix_dedup")
        for batch in batches:
            held, size = [], 0
            for doc, twin, text in zip(*(batch.column(k) for k in range(3)), strict=True):
                text = text.as_py()
                data = text.encode("utf-8", "surrogatepass") if text else b""
                if len(data) < length:
                    continue
                found = regions(data, length)
                held.append((np.full(len(found[0]), doc.as_py()), np.full(len(found[0]), twin.as_py()), *found))
                size += len(found[0])
                if size > 50_000:
                    yield _record(held)
                    held, size = [], 0
            if held:
                yield _record(held)

    def _record(held: list) -> pa.RecordBatch:
        cols = [np.concatenate(c) for c in zip(*held, strict=True)]
        kinds = [pa.int64()] * 6 + [pa.int32()] * 2
        return pa.RecordBatch.from_arrays([pa.array(c.astype(k.to_pandas_dtype()), k) for c, k in zip(cols, kinds, strict=True)], names=["doc", "twin", "anchor", "region", "region2", "at", "many", "off"])

    return docs.mapInArrow(run, "doc bigint, twin bigint, anchor bigint, region bigint, region2 bigint, at bigint, many int, off int")


_PIECES = {"anchor": pa.int64(), "slot": pa.int32(), "core": pa.int64(), "doc": pa.int64(), "twin": pa.int64(), "at": pa.int64(), "many": pa.int32(), "settled": pa.bool_(), "piece": pa.binary()}
_PIECE_SCHEMA = "anchor bigint, slot int, core bigint, doc bigint, twin bigint, at bigint, many int, settled boolean, piece binary"


def _cut_regions(wanted: DataFrame, length: int) -> DataFrame:
    """(doc, twin, text, list of regions) rows to one row a region with its bytes; for a hot anchor one row a region and slot."""

    def cut(data: bytes, p: dict, doc: int, twin: int) -> Iterator[tuple]:
        if not p["hot"]:
            yield p["anchor"], 0, 0, doc, twin, p["at"], p["many"], p["settled"], data[p["at"] : p["at"] + p["many"] + length - 1]
            return
        anchor_at, size = p["at"] + p["off"], min(SLOT, length // 4)
        # Window j has distance off - j from the anchor.
        for slot in range(max(0, p["off"] - p["many"] + 1) // size, p["off"] // size + 1):
            first, last = max(0, p["off"] - slot * size - size + 1), min(p["many"] - 1, p["off"] - slot * size)
            core = data[anchor_at - slot * size : anchor_at - slot * size - size + 1 + length]
            digest = int.from_bytes(hashlib.blake2b(core, digest_size=8).digest(), "big", signed=True)
            yield p["anchor"], slot, digest, doc, twin, p["at"] + first, last - first + 1, p["settled"], data[p["at"] + first : p["at"] + last + length]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("suffix_dedup")
        for batch in batches:
            rows: list[tuple] = []
            size = 0
            for doc, twin, text, parts in zip(*(batch.column(k) for k in range(4)), strict=True):
                data = text.as_py().encode("utf-8", "surrogatepass")
                for p in parts.as_py():
                    for row in cut(data, p, doc.as_py(), twin.as_py()):
                        rows.append(row)
                        size += len(row[-1])
                    if size > 2_000_000:
                        yield _records(_PIECES, rows)
                        rows, size = [], 0
            if rows:
                yield _records(_PIECES, rows)

    return wanted.mapInArrow(run, _PIECE_SCHEMA)


def _compare(pieces: DataFrame, length: int) -> DataFrame:
    """Runs of duplicate windows of the regions that are not settled: (doc, twin, at, many). Groups of bounded size come in order."""

    def runs_of(rows: list[tuple], hits: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        hit = np.unique(np.concatenate(hits)) if hits else np.empty(0, np.int64)
        which, place = hit >> _SHIFT, hit & (1 << _SHIFT) - 1
        keep = np.array([not r[3] for r in rows], bool)[which]
        which, place = which[keep], place[keep]
        if len(which):
            start = np.flatnonzero(np.concatenate(([True], (which[1:] != which[:-1]) | (place[1:] != place[:-1] + 1))))
            n = np.diff(np.append(start, len(which)))
            picked = [rows[k] for k in which[start]]
            columns = [[r[0] for r in picked], [r[1] for r in picked], np.array([r[2] for r in picked], np.int64) + place[start], n.astype(np.int32)]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, [pa.int64()] * 3 + [pa.int32()], strict=True)], names=["doc", "twin", "at", "many"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("suffix_dedup")
        family, group = SuffixFamily(length), None
        rows: list[tuple] = []
        hits: list[np.ndarray] = []
        fresh: list[tuple[int, bytes, int]] = []
        windows = 0

        def absorb() -> None:
            """Give the gathered regions to the family; only where they came from stays."""
            nonlocal windows
            if fresh:
                sizes = np.array([len(piece) for _, piece, _ in fresh])
                begins = np.cumsum(sizes) - sizes
                places = np.concatenate([at + np.arange(many) for at, (_, _, many) in zip(begins, fresh, strict=True)])
                numbers = np.concatenate([(k << _SHIFT) + np.arange(many) for k, _, many in fresh])
                hits.append(family.add(np.frombuffer(b"".join(piece for _, piece, _ in fresh), np.uint8), places, numbers))
                fresh.clear()
            windows = 0

        for batch in batches:
            keys = zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True)
            for key, *row in zip(keys, *(batch.column(k).to_pylist() for k in range(3, 9)), strict=True):
                if windows >= BATCH_WINDOWS:
                    absorb()
                if key != group and not fresh:
                    # A group has ended with a batch: nothing after it can be equal to what the levels hold.
                    yield from runs_of(rows, hits)
                    family, rows, hits = SuffixFamily(length), [], []
                group = key
                fresh.append((len(rows), row[5], row[3]))
                rows.append((row[0], row[1], row[2], row[4]))
                windows += row[3]
        absorb()
        yield from runs_of(rows, hits)

    return pieces.mapInArrow(run, "doc bigint, twin bigint, at bigint, many int")


def _window_hashes(pieces: DataFrame, length: int) -> DataFrame:
    """(h1, h2, doc, twin, at, settled) of every window."""
    kinds = {"h1": pa.int64(), "h2": pa.int64(), "doc": pa.int64(), "twin": pa.int64(), "at": pa.int64(), "settled": pa.bool_()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("suffix_dedup")
        for batch in batches:
            for doc, twin, at, many, settled, piece in zip(*(batch.column(k).to_pylist() for k in range(3, 9)), strict=True):
                raw, j = np.frombuffer(piece, np.uint8), np.arange(many)
                hashes = [_stretches(_sums(raw, k), j, length, k).view(np.int64) for k in (0, 1)]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip((*hashes, np.full(many, doc), np.full(many, twin), at + j, np.full(many, settled)), kinds.values(), strict=True)], names=list(kinds))

    return pieces.mapInArrow(run, "h1 bigint, h2 bigint, doc bigint, twin bigint, at bigint, settled boolean")


def _parted(pieces: DataFrame, length: int) -> list[DataFrame]:
    """Duplicate windows among the slots of hot anchors: by the family where few share a core, by counts beyond it; two written tables."""
    key = ["anchor", "slot", "core"]
    slots = materialise(pieces, "slots")
    # Counts are written before they are joined: a side that is a plain shuffle is what AQE can split.
    met = materialise(slots.groupBy(*key).agg(F.count("*").alias("n")).where("n > 1"), "met")
    shared = materialise(slots.join(met.hint("merge"), key), "shared")
    few = shared.where(F.col("n") <= HOT_REGIONS).drop("n").repartition(*key).sortWithinPartitions(*key)
    found = materialise(_compare(few, length), "compared")
    hashes = materialise(_window_hashes(shared.where(F.col("n") > HOT_REGIONS).drop("n"), length), "windows")
    twice = materialise(hashes.groupBy("h1", "h2").agg(F.count("*").alias("n")).where("n > 1").select("h1", "h2"), "twice")
    counted = hashes.where("not settled").join(twice.hint("merge"), ["h1", "h2"]).select("doc", "twin", "at", F.lit(1).alias("many"))
    counted = materialise(counted, "counted")
    discard(slots, met, shared, hashes, twice)
    return [found, counted]


def duplicate_windows(docs: DataFrame, length: int) -> tuple[DataFrame, list[DataFrame]]:
    """(doc, twin, at, many) runs of ``many`` duplicate windows from byte ``at``, and the tables written on the way, which it still reads;
    ``docs`` has doc, twin, text."""
    anchors = materialise(_anchors(docs, length), "anchors")
    pair = F.struct("region", "region2")
    counted = anchors.groupBy("anchor").agg(F.count("*").alias("n"), F.min(pair).alias("lo"), F.max(pair).alias("hi"))
    repeated = materialise(counted.where("n > 1").select("anchor", (F.col("lo") < F.col("hi")).alias("mixed")), "repeated")
    hits = materialise(anchors.join(repeated, "anchor"), "hits")
    discard(anchors, repeated)
    alike = hits.where("not mixed").select("doc", "twin", "at", "many")
    region = ["anchor", "region", "region2"]
    classes = hits.where("mixed").groupBy(*region).agg(F.count("*").alias("n"), F.min(F.struct("doc", "twin", "at", "many", "off")).alias("one"))
    classes = materialise(classes, "classes")
    # Written by itself, so that a region with very many copies is a skewed join that AQE splits.
    settled = materialise(hits.where("mixed").join(classes.where("n > 1").select(*region).hint("merge"), region).select("doc", "twin", "at", "many"), "settled")
    spread = classes.groupBy("anchor").agg((F.count("*") > HOT_REGIONS).alias("hot"))
    parts = classes.join(spread, "anchor").select("one.doc", "one.twin", F.struct("anchor", "one.at", "one.many", "one.off", (F.col("n") > 1).alias("settled"), "hot").alias("p"))
    listed = parts.groupBy("doc", "twin").agg(F.collect_list("p").alias("parts"))
    wanted = docs.where("text is not null").join(listed, ["doc", "twin"]).select("doc", "twin", "text", "parts").dropDuplicates(["doc", "twin"])
    few = wanted.withColumn("parts", F.filter("parts", lambda p: ~p["hot"])).where(F.size("parts") > 0)
    pieces = _cut_regions(few, length).repartition("anchor").sortWithinPartitions("anchor")
    found = alike.unionAll(settled).unionAll(_compare(pieces, length))
    hot = wanted.withColumn("parts", F.filter("parts", lambda p: p["hot"])).where(F.size("parts") > 0)
    written = [hits, classes, settled]
    if not spread.where("hot").isEmpty():
        parted = _parted(_cut_regions(hot, length), length)
        found, written = found.unionAll(parted[0]).unionAll(parted[1]), [*written, *parted]
    return found, written


def repeated_spans(docs: DataFrame, length: int = 200, key: str = "doc_id", text: str = "text") -> tuple[DataFrame, str]:
    """All columns of ``docs`` and one more, whose name comes second: packed runs of duplicate windows, null if none."""
    ship(docs.sparkSession)
    doc, twin, runs = (unused(docs.columns, f"_repeat_{x}") for x in ("doc", "twin", "runs"))
    tagged = docs.withColumns({doc: F.coalesce(F.col(key).cast("bigint"), F.lit(_NO_ID)), twin: F.xxhash64(F.coalesce(F.col(text), F.lit("")))})
    slim = tagged.select(F.col(doc).alias("doc"), F.col(twin).alias("twin"), F.col(text).alias("text"))
    found, written = duplicate_windows(slim, length)
    packed = found.groupBy("doc", "twin").agg(F.collect_list(F.shiftleft("at", _SHIFT) + F.col("many")).alias("runs")).toDF(doc, twin, runs)
    packed = materialise(packed, "runs")
    discard(*written)
    return tagged.join(packed, [doc, twin], "left").select(*docs.columns, runs), runs


def spans_of(runs: list[int] | None, length: int) -> list[tuple[int, int]]:
    """Maximal removed byte spans of packed window runs."""
    out: list[tuple[int, int]] = []
    for packed in sorted(runs or ()):
        lo = packed >> _SHIFT
        hi = lo + (packed & (1 << _SHIFT) - 1) + length - 1
        if out and lo <= out[-1][1]:
            if hi > out[-1][1]:
                out[-1] = (out[-1][0], hi)
        else:
            out.append((lo, hi))
    return out


def kept_bytes(data: bytes, spans: list[tuple[int, int]]) -> bytes:
    if not spans:
        return data
    edges = [0, *[x for s in spans for x in s], len(data)]
    return b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True))


def whole_characters(data: bytes, spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans drawn in so that no character is cut."""
    out = []
    for lo, hi in spans:
        while lo < hi and data[lo] & 0xC0 == 0x80:
            lo += 1
        while hi > lo and hi < len(data) and data[hi] & 0xC0 == 0x80:
            hi -= 1
        if lo < hi:
            out.append((lo, hi))
    return out


def removal_digests(docs: DataFrame, length: int = 200, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_bytes, n_removed, n_spans, kept_sha256) a document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("suffix_dedup")
        for batch in batches:
            rows = []
            for t, runs in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                data = t.encode("utf-8", "surrogatepass") if t else b""
                spans = spans_of(runs, length)
                rows.append((len(data), sum(b - a for a, b in spans), len(spans), hashlib.sha256(kept_bytes(data, spans)).hexdigest()))
            cols = list(zip(*rows, strict=True)) or [[], [], [], []]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, pa.int64()) for c in cols[:3]], pa.array(cols[3], pa.string())], names=[key, "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    spans, _ = repeated_spans(docs.select(F.col(key).cast("bigint").alias(key), text), length, key, text)
    return spans.mapInArrow(run, f"`{key}` bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string")


def without_repeats(docs: DataFrame, length: int = 200, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with repeated spans cut out of ``text``, at whole characters; all other columns as they are."""
    columns = docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("suffix_dedup")
        at = columns.index(text)
        for batch in batches:
            kept = []
            for t, runs in zip(batch.column(at).to_pylist(), batch.column(len(columns)).to_pylist(), strict=True):
                if runs:
                    data = t.encode("utf-8", "surrogatepass")
                    t = kept_bytes(data, whole_characters(data, spans_of(runs, length))).decode("utf-8", "surrogatepass")
                kept.append(t)
            cols = [pa.array(kept, pa.string()) if k == at else batch.column(k) for k in range(len(columns))]
            yield pa.RecordBatch.from_arrays(cols, names=columns)

    return repeated_spans(docs, length, key, text)[0].mapInArrow(run, docs.schema)
