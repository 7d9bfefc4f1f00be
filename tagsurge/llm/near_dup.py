"""Near-duplicate documents by word shingles: MinHash signatures, a multi-index Hamming join, exact links.

Every document's distinct shingles give a signature of 32 components of 16 bits, the low bits of 32
minima. The signature is split into 8 chunks of 4 components, and filed under every chunk with every single
component left out: 32 keys. By the pigeonhole principle two signatures with at most 15 components
apart have a chunk with at most one of them, so all pairs within that distance meet under a key. The number of
components in which a pair at similarity s differs is binomial with 1 - s; at 80 % the pair misses all keys
with probability 1.1e-6, at 70 %, the least that is taken, with 2.2e-4.

Documents with equal shingle sets are one node from the start. Under a key each node is paired
with one hub only, the node that meets most others; links are confirmed on the full sets, so a group of n copies costs about n
pairs. Nodes under a key that then still spans several components are compared once more: each is
filed under its rarest shingles, so many that two similar sets share one, and pairs from different
components that meet there are tried too. A passage that many documents share is no rare shingle of
theirs, so it does not bring them together. Pairs whose signatures or sketches are further apart than a pair of the
similarity is with probability ``MISSED`` are not confirmed. So of the links between nodes that meet under a key, which may join two components,
all are found but for that probability; a link is reported only when the full sets have the similarity.

Defined results: a document of fewer words than a shingle has one shingle, all its words; a null
or wordless text has an empty set, no link, and is a component of its own. Rows that repeat a
doc_id with other texts are documents of their own: a component is named by the smallest id whose
first set (by digest) it holds, or by the id that all its sets repeat. A row with a null doc_id cannot name or be
named: it is linked with nothing, its component_id is null, and it is kept.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import cache
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.llm.common import connected_components, discard, materialise, ship, worker_of

COMPONENTS, CHUNK = 32, 4
#: Nodes whose shingles are counted, and counts kept, to put rare shingles first.
ORDER_NODES, ORDER_TOKENS = 10_000, 200_000
#: Bits of a sketch.
SKETCH_BITS = 256
#: How often at most a pair at the similarity is taken for one that is further apart.
MISSED = 1e-9
LEAST_PERCENT = 70
#: Nodes of a block when sets are compared.
BLOCK = 128
_SEED = np.random.default_rng(20240229)
_MULTIPLIERS = (_SEED.integers(1, 1 << 63, COMPONENTS, dtype=np.uint64) << np.uint64(1)) | np.uint64(1)
_OFFSETS = _SEED.integers(0, 1 << 63, COMPONENTS, dtype=np.uint64)
_SKETCH_MULTIPLIERS = (_SEED.integers(1, 1 << 63, SKETCH_BITS, dtype=np.uint64) << np.uint64(1)) | np.uint64(1)
_SKETCH_OFFSETS = _SEED.integers(0, 1 << 63, SKETCH_BITS, dtype=np.uint64)
_BYTE_CODES = _SEED.integers(1, 1 << 63, 256, dtype=np.uint64)
_BYTE_CODES[65:91] = _BYTE_CODES[97:123]
_SPACES = np.zeros(256, bool)
_SPACES[[0x20, *range(0x09, 0x0E)]] = True
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        size = max(1 << 17, 1 << int(n - 1).bit_length())
        _POWERS[:] = [np.concatenate((np.ones(1, np.uint64), np.cumprod(np.full(size - 1, b, np.uint64)))) for b in (_BASE, _INVERSE)]
    return _POWERS[0], _POWERS[1]


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


@cache
def most_apart(places: int, percent: int, share: float = 1.0) -> int:
    """In how many of so many places two sets of the similarity differ at most, but for ``MISSED``; each differs with ``share`` of the dissimilarity."""
    p = share * (100 - percent) / 100
    tail, at = 0.0, places
    while at > 0:
        tail += comb(places, at) * p**at * (1 - p) ** (places - at)
        if tail > MISSED:
            return at
        at -= 1
    return 0


def word_hashes(text: str | None) -> np.ndarray:
    """A 64-bit hash of each word, A-Z lower-cased, in order."""
    if not text:
        return np.empty(0, np.uint64)
    data = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    gap = _SPACES[data]
    edge = np.diff(np.concatenate(([1], gap.view(np.int8), [1])))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    if not len(starts):
        return np.empty(0, np.uint64)
    up, down = _powers(len(data) + 1)
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(_BYTE_CODES[data] * up[: len(data)], dtype=np.uint64)))
    return _mix((sums[ends] - sums[starts]) * down[starts])


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's shingles."""
    w = word_hashes(text)
    if not len(w):
        return w
    n = max(1, len(w) - words + 1)
    width = min(words, len(w))
    h = np.full(n, np.uint64(width), np.uint64)
    for k in range(width):
        h = _mix(h * np.uint64(0xD6E8FEB86659FD93) + w[k : k + n])
    return np.unique(h)


def signature(shingles: np.ndarray) -> np.ndarray:
    """32 components of 16 bits."""
    out = np.empty(COMPONENTS, np.uint16)
    for k in range(COMPONENTS):
        out[k] = _mix((shingles * _MULTIPLIERS[k] + _OFFSETS[k]).min(keepdims=True))[0] & np.uint64(0xFFFF)
    return out


def chunk_keys(sig: np.ndarray) -> np.ndarray:
    """The 32 keys of a signature: each chunk with each of its components left out, packed without loss."""
    chunks = sig.astype(np.uint64).reshape(-1, CHUNK)
    out = np.zeros((len(chunks), CHUNK), np.uint64)
    for skip in range(CHUNK):
        for k in range(CHUNK):
            if k != skip:
                out[:, skip] = (out[:, skip] << np.uint64(16)) | chunks[:, k]
        out[:, skip] |= (np.arange(len(chunks), dtype=np.uint64) * np.uint64(CHUNK) + np.uint64(skip)) << np.uint64(48)
    return out.ravel().astype(np.int64)


def document_features(docs: DataFrame, words: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, text_hash, n_shingles, set_digest, sig, keys) a document; nulls for the last three without words."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("near_dup")
        for batch in batches:
            n, digest, sig, keys = [], [], [], []
            for t in batch.column(2).to_pylist():
                s = shingle_set(t, words)
                n.append(len(s))
                if len(s):
                    found = signature(s)
                    digest.append(hashlib.md5(s.tobytes()).digest())
                    sig.append(found.tobytes())
                    keys.append(chunk_keys(found))
                else:
                    digest.append(None)
                    sig.append(None)
                    keys.append(None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(digest, pa.binary()), pa.array(sig, pa.binary()), pa.array(keys, pa.list_(pa.int64()))],
                names=[key, "text_hash", "n_shingles", "set_digest", "sig", "keys"],
            )

    return docs.select(F.col(key).cast("bigint").alias(key), F.xxhash64(text).alias("text_hash"), text).mapInArrow(run, f"`{key}` bigint, text_hash bigint, n_shingles bigint, set_digest binary, sig binary, keys array<bigint>")


def _near_enough(pairs: DataFrame, percent: int) -> DataFrame:
    """Pairs whose set sizes and signatures allow the similarity. ``sig_a``/``sig_b`` as binary, ``n_a``/``n_b``."""

    farthest = most_apart(COMPONENTS, percent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("near_dup")
        for batch in batches:
            a, b = (np.frombuffer(b"".join(batch.column(k).to_pylist()), np.uint16).reshape(-1, COMPONENTS) for k in (2, 3))
            ok = (a != b).sum(1) <= farthest
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(ok))

    sized = pairs.where((F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * percent) & F.col("a").isNotNull() & F.col("b").isNotNull())
    return sized.select("a", "b", "sig_a", "sig_b").mapInArrow(run, "a bigint, b bigint")


def _confirm(pairs: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """Of distinct (a, b) pairs those whose full shingle sets reach the similarity. ``texts``: (node, text), a row a node.

    Nodes with one smallest partner form a family, a family of many nodes several blocks by a hash,
    and a pair belongs to its two blocks. A text travels once for each couple of blocks it has
    pairs in, not once a pair, and its set is made once there.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("near_dup")
        place, sets = None, {}
        for batch in batches:
            left, right = [], []
            for g, a, b, text in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                if g != place:
                    place, sets = g, {}
                if b is None:
                    sets[a] = shingle_set(text, words)
                    continue
                x, y = sets[a], sets[b]
                both = len(x) + len(y) - len(np.union1d(x, y))
                if both and 100 * both >= percent * (len(x) + len(y) - both):
                    left.append(a)
                    right.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])

    ends = pairs.select(F.col("a").alias("node"), F.col("b").alias("other")).unionAll(pairs.select(F.col("b").alias("node"), F.col("a").alias("other")))
    family = ends.groupBy("node").agg(F.least("node", F.min("other")).alias("family"))
    blocks = F.ceil(F.col("n") / BLOCK).cast("bigint")
    block = family.join(family.groupBy("family").agg(F.count("*").alias("n")), "family").select("node", F.xxhash64("family", F.pmod(F.xxhash64("node"), blocks)).alias("block"))
    block = materialise(block, "blocks")
    placed = pairs.join(block.toDF("a", "block_a"), "a").join(block.toDF("b", "block_b"), "b")
    placed = materialise(placed.select(F.xxhash64(F.least("block_a", "block_b"), F.greatest("block_a", "block_b")).alias("g"), "a", "b"), "placed")
    wanted = placed.select("g", F.col("a").alias("node")).unionAll(placed.select("g", F.col("b").alias("node"))).distinct()
    rows = wanted.join(texts, "node").select("g", F.col("node").alias("a"), F.lit(None).cast("bigint").alias("b"), "text")
    rows = rows.unionAll(placed.select("g", "a", "b", F.lit(None).cast("string").alias("text")))
    return rows.repartition("g").sortWithinPartitions("g", F.col("b").asc_nulls_first()).mapInArrow(run, "a bigint, b bigint")


def _token_order(texts: DataFrame, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that are common among the nodes, sorted, and how common each is.

    Counted on a bounded sample of nodes, and the commonest ``ORDER_TOKENS`` kept. It only decides
    which shingles come first in a prefix; any order gives the same links.
    """
    share = min(1.0, ORDER_NODES / max(1, texts.count()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("near_dup")
        for batch in batches:
            for t in batch.column(0).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(shingle_set(t, words).view(np.int64))], names=["token"])

    chosen = texts.where(F.pmod(F.xxhash64("node"), F.lit(1 << 20)) < int(share * (1 << 20)))
    counted = chosen.select("text").mapInArrow(run, "token bigint").groupBy("token").agg(F.count("*").alias("n")).where("n > 1")
    rows = counted.orderBy(F.col("n").desc(), "token").limit(ORDER_TOKENS).collect()
    token = np.array([r["token"] for r in rows], np.int64).view(np.uint64)
    count = np.array([r["n"] for r in rows], np.int64)
    order = np.argsort(token)
    return token[order], count[order]


def sketch(shingles: np.ndarray) -> np.ndarray:
    """One bit of each of 256 minima, as four 64-bit integers."""
    low = np.full(SKETCH_BITS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(shingles), 256):
        np.minimum(low, (shingles[at : at + 256, None] * _SKETCH_MULTIPLIERS + _SKETCH_OFFSETS).min(0), out=low)
    return np.packbits((_mix(low) & np.uint64(1)).astype(bool)).view(np.int64)


def _prefixes(texts: DataFrame, words: int, percent: int) -> DataFrame:
    """(token, node, component, n, ahead, s0..s3): each node's rarest shingles, so many that two sets of the
    similarity asked for must share one of them (prefix filtering), with its size, how many of its
    shingles are as common or more, and its sketch."""
    shared = texts.sparkSession.sparkContext.broadcast(_token_order(texts, words))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker_of("near_dup")
        known, count = shared.value
        for batch in batches:
            for node, text, component in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                s = shingle_set(text, words)
                if not len(s):
                    continue
                fixed = [node, component, len(s), *sketch(s)]
                n = len(s) + percent * len(s) // -100 + 1
                if len(known):
                    at = np.minimum(np.searchsorted(known, s), len(known) - 1)
                    s = s[np.argsort(np.where(known[at] == s, count[at], 0), kind="stable")]
                columns = [pa.array(s[:n].view(np.int64)), pa.array(len(s) - np.arange(len(s[:n]))), *(pa.array(np.full(len(s[:n]), x, np.int64)) for x in fixed)]
                yield pa.RecordBatch.from_arrays(columns, names=["token", "ahead", "node", "component", "n", "s0", "s1", "s2", "s3"])

    return texts.select("node", "text", "component").mapInArrow(run, "token bigint, ahead bigint, node bigint, component bigint, n bigint, s0 bigint, s1 bigint, s2 bigint, s3 bigint")


def _across(filed: DataFrame, percent: int) -> DataFrame:
    """Distinct (a, b) pairs of different components that share a prefix shingle and can be similar enough.

    Under its first shared shingle a pair has all it shares still ahead in both sets, so a pair of
    the similarity asked for passes there. Copies with many edits of their own have those first, and
    too little ahead when they come to what they share.
    """
    left, right = (filed.select("token", *(F.col(c).alias(f"{c}_{s}") for c in filed.columns if c != "token")) for s in "ab")
    apart = sum((F.bit_count(F.col(f"s{k}_a").bitwiseXOR(F.col(f"s{k}_b"))) for k in range(1, 4)), F.bit_count(F.col("s0_a").bitwiseXOR(F.col("s0_b"))))
    able = (F.col("node_a") < F.col("node_b")) & (F.col("component_a") != F.col("component_b")) & (F.least("ahead_a", "ahead_b") * (100 + percent) >= (F.col("n_a") + F.col("n_b")) * percent)
    return left.join(right, "token").where(able & (apart <= most_apart(SKETCH_BITS, percent, 0.5))).select(F.col("node_a").alias("a"), F.col("node_b").alias("b")).distinct()


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_shingles, component_id, kept) a document; see the module's text."""
    return _placed(docs, words, percent, key, text).select(key, "n_shingles", "component_id", "kept")


def _nodes(features: DataFrame, key: str) -> DataFrame:
    """(set_digest, node, id, text_hash, n_shingles, sig, keys) a shingle set: the row with its smallest id.

    A node is that id; of several sets with one smallest id all but the first get a number of their own.
    """
    nodes = features.where("set_digest is not null").groupBy("set_digest").agg(F.min(F.struct(F.col(key).alias("id"), "text_hash", "n_shingles", "sig", "keys")).alias("x"))
    nodes = materialise(nodes.select("set_digest", "x.id", "x.text_hash", "x.n_shingles", "x.sig", "x.keys"), "nodes")
    clash = nodes.groupBy("id").agg(F.count("*").alias("sets"), F.min("set_digest").alias("first")).where("sets > 1").select("id", "first")
    if clash.isEmpty():
        return nodes.withColumn("node", F.col("id"))
    own = F.lit(1 << 62) + F.pmod(F.xxhash64("set_digest"), F.lit(1 << 62))
    numbered = nodes.join(clash, "id", "left").withColumn("node", F.when(F.col("set_digest") != F.col("first"), own).otherwise(F.col("id")))
    return materialise(numbered.drop("first"), "nodes")


def _placed(docs: DataFrame, words: int, percent: int, key: str, text: str) -> DataFrame:
    """(key, text_hash, n_shingles, component_id, kept, node) a document."""
    if not LEAST_PERCENT <= percent <= 100 or words < 1:
        raise ValueError(f"similarities from {LEAST_PERCENT} to 100 percent are found, and shingles of a word or more")
    ship(docs.sparkSession)
    unnamed = document_features(docs.where(F.col(key).isNull()), words, key, text)
    docs = docs.where(F.col(key).isNotNull())
    features = materialise(document_features(docs, words, key, text), "features")
    nodes = _nodes(features, key)
    filed = nodes.select("node", F.explode("keys").alias("k"))
    shared = materialise(filed.groupBy("k").agg(F.count("*").alias("n")).where("n > 1"), "shared-keys")
    met_all = materialise(filed.join(shared, "k"), "members")
    # The hub of a key is its node that meets most others under all its keys: an original meets all
    # its edited copies, where two copies may be too far apart to be linked themselves.
    met = met_all.groupBy("node").agg(F.sum("n").alias("met"))
    hubs = met_all.join(met, "node").groupBy("k").agg((-F.max(F.struct("met", (-F.col("node")).alias("minus")))["minus"]).alias("hub"))
    hubs = materialise(hubs, "hubs")
    members = materialise(met_all.join(hubs, "k").select("k", "hub", "node"), "members")
    discard(shared, met_all, hubs)
    about = nodes.select("node", "n_shingles", "sig")
    side = {s: about.select(F.col("node").alias(s), F.col("n_shingles").alias(f"n_{s}"), F.col("sig").alias(f"sig_{s}")) for s in "ab"}
    pairs = members.where("hub <> node").select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct()
    pairs = pairs.join(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")).where("a < b"), ["a", "b"], "left_anti")
    tried = materialise(_near_enough(pairs.join(side["b"], "b").join(side["a"], "a"), percent), "pairs")
    source = docs.select(F.col(key).cast("bigint").alias("id"), F.xxhash64(text).alias("text_hash"), F.col(text).alias("text")).where("text is not null")
    # Texts of all that meet another node anywhere, brought out of the table once for both rounds.
    wanted = nodes.join(members.select("node").distinct(), "node", "left_semi").select("node", "id", "text_hash")
    texts = source.join(wanted, ["id", "text_hash"]).select("node", "text").dropDuplicates(["node"])
    texts = materialise(texts, "texts")
    links = materialise(_confirm(tried, texts, words, percent), "links")
    component = materialise(_components(links), "component")
    # The exact rest: nodes under a shared key that lie in different components.
    placed = members.select("k", "node").join(component, "node", "left").withColumn("component", F.coalesce("component", "node"))
    mixed = placed.groupBy("k").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("k")
    rest = materialise(placed.join(mixed, "k").select("node", "component").distinct(), "rest")
    filed_again = materialise(_prefixes(texts.join(rest, "node"), words, percent), "prefixes")
    before, first = tried.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), tried
    tried = materialise(_across(filed_again, percent).join(before, ["a", "b"], "left_anti"), "pairs")
    discard(rest, filed_again, first, members)
    if not tried.isEmpty():
        more = materialise(_confirm(tried, texts, words, percent), "links")
        if not more.isEmpty():
            discard(component)
            component = materialise(_components(links.unionAll(more)), "component")
        discard(more)
    discard(texts, tried, links)
    whole = nodes.select("set_digest", "node", "id").join(component, "node", "left").withColumn("component", F.coalesce("component", "node"))
    # Components without any id's first set are named by the id that their first node repeats.
    renamed = nodes.where(F.col("node") != F.col("id")).select(F.col("node").alias("component"), F.col("id").alias("name"))
    if renamed.isEmpty():
        whole = whole.withColumn("name", F.col("component"))
    else:
        whole = whole.join(renamed, "component", "left").withColumn("name", F.coalesce("name", "component"))
    whole = whole.select("set_digest", "node", F.col("name").alias("component_id"), F.when(F.col("node") == F.col("component"), F.col("id")).alias("first_id"))
    placed = features.where("set_digest is not null").select(key, "text_hash", "n_shingles", "set_digest").join(whole, "set_digest")
    placed = placed.select(key, "text_hash", "n_shingles", "component_id", F.coalesce(F.col(key) == F.col("first_id"), F.lit(False)).alias("kept"), "node")
    lone = features.where("set_digest is null").unionAll(unnamed)
    return placed.unionAll(lone.select(key, "text_hash", "n_shingles", F.col(key).alias("component_id"), F.lit(True).alias("kept"), F.col("text_hash").alias("node")))


def _components(links: DataFrame) -> DataFrame:
    return connected_components(links.select(F.col("a").alias("src"), F.col("b").alias("dst")))


def one_of_each(docs: DataFrame, words: int = 5, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The document that names each component; columns as they are.

    Of rows with one id and one shingle set one stays. Rows with a null id are no group's first and all stay.
    """
    named = docs.where(F.col(key).isNotNull())
    kept = _placed(named.select(key, text), words, percent, key, text).where("kept").select(F.col(key).alias("_kept_id"), F.col("text_hash").alias("_kept_hash"), F.col("node").alias("_node")).distinct()
    chosen = named.join(kept, (named[key].cast("bigint") == kept["_kept_id"]) & (F.xxhash64(named[text]) == kept["_kept_hash"]))
    if not named.groupBy(key).count().where("count > 1").isEmpty():
        chosen = chosen.dropDuplicates([key, "_node"])
    return chosen.select(*docs.columns).unionAll(docs.where(F.col(key).isNull()))
