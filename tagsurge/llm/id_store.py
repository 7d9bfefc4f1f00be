"""Token ids in a binary store, compressed by Re-Pair grammars.

Each document's text is encoded with a ``tokenizers`` vocabulary file, an end id is appended, and
documents are laid out in ascending doc_id order: a range partition of the ids is a shard, a shard
is a run of blocks of bounded size. Inside a block the most frequent adjacent id pairs are replaced by
nonterminals, round after round, until no pair is left that repays its rule; the block holds the rules, what each
rule expands to in length, the remaining symbols and the documents' lengths, so one document can be
decoded alone.

The store is a Parquet folder with one row a block (binary ``payload`` beside the block's range of
ids and sizes): Spark's committer makes it safe against lost executors and readers can skip blocks
by min/max statistics.

Block payload, little endian: 4-byte magic ``RPB2``; uint32 size of the head; the head, deflated;
the symbols in chunks of ``CHUNK_SYMBOLS``, each deflated by itself. The head has six uint32 (documents, terminals,
rules, symbols, ids, chunks); then int64 doc ids, uint32 document lengths, uint32 terminals (the ids that
symbols below their number stand for), uint32 rule pairs (left, right; rule k is the symbol after all
terminals and k rules), uint32 rule expansion lengths, and for each chunk its size in bytes and the
ids it expands to, both uint32. Symbols are uint16 where 65,536 suffice and uint32 otherwise. A document is read from the
head and the chunks that it lies in.

Defined results: a null text counts as empty and gives the end id alone. Rows that repeat a doc_id
stay apart, in text order. A null doc_id sorts first and is kept as null (the smallest long stands for it in the file).
A vocabulary whose splitter is not the one known here is encoded text by text by the library alone.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagsurge.llm.common import ship

MAGIC = b"RPB2"
#: Words kept in each of two generations: the older goes when the newer is full.
MEMO_ENTRIES = 600_000
#: A block closes once it holds so many ids.
BLOCK_IDS = 2_000_000
#: Symbols that are inflated together.
CHUNK_SYMBOLS = 1 << 16
#: Places from which a rule of 12 bytes repays itself in symbols of two bytes.
LEAST_PLACES = 8
_NULL_ID = -(1 << 63)
#: ASCII and Latin-1 letters: composed already, and lower-cased alike by Python and the library.
_PLAIN = re.compile(r"[\x21-\x7e\xc0-\xd6\xd8-\xf6\xf8-\xff]+")
_TAILED = re.compile(r"([a-z0-9\xdf-\xf6\xf8-\xff]+)([.,;:!?*#$%&]+)")
#: Letters alone, with a mark of punctuation after them at most.
_LETTERS = re.compile(r"([A-Za-z\xc0-\xd6\xd8-\xf6\xf8-\xff]+)([.,;:!?]?)")
#: Separators of str.split() that the vocabulary's pattern does not take for white space.
_ODD_SPACE = re.compile("[\x1c-\x1f]")
_BEYOND = re.compile("[^\x00-\xff]")
# The normaliser and splitter under which texts may be encoded word by word.
_KNOWN = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
    "post_processor": None,
}


class WordEncoder:
    """Ids by the tokenizers library, word by word with a bounded memo.

    The vocabulary's splitter never joins text across white space, so a text's ids are the ids of
    its words in a row. Texts of Latin-1 characters, which are composed already, are lower-cased as a whole, others word by
    word where a word is of such letters, and a word's trailing punctuation, a piece of its
    own for the splitter, is encoded apart: fewer distinct words reach the library. Words of letters alone,
    which the normaliser and splitter leave in one piece, go to the library's model at once, their bytes spelt as
    its byte-level step spells them.
    Under any other normaliser or splitter whole texts go to the library.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.library = Tokenizer.from_file(path)
        spell = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False).pre_tokenize_str
        self.spelt = {c: spell(chr(c))[0][0] for c in range(0xC0, 0x100)}
        told = json.loads(self.library.to_str())
        self.wordwise = all(told[k] == v for k, v in _KNOWN.items())
        self.special = [t["content"].lower() for t in told["added_tokens"]]
        self.tokenize = self.library.model.tokenize
        self.code, self.kind = ("H", np.uint16) if self.library.get_vocab_size() < 1 << 16 else ("I", np.uint32)
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _whole(self, text: str) -> bytes:
        return array(self.code, self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def _letters(self, low: str) -> bytes:
        return array(self.code, [t.id for t in self.tokenize(low if low.isascii() else low.translate(self.spelt))]).tobytes()

    def _split(self, word: str) -> bytes:
        plain = _LETTERS.fullmatch(word)
        if plain:
            body, tail = plain.groups()
            low = body.lower()
            if tail or low != word:
                ids = self.memo.get(low) or self._word(low)
                return ids + (self.memo.get(tail) or self._word(tail)) if tail else ids
            return self._letters(low)
        low = word.lower()
        if not _PLAIN.fullmatch(word) or any(x in low for x in self.special):
            return self._whole(word)
        tailed = _TAILED.fullmatch(low)
        if tailed:
            return b"".join([self.memo.get(part) or self._word(part) for part in tailed.groups()])
        return self._whole(word) if low == word else self.memo.get(low) or self._word(low)

    def _word(self, word: str) -> bytes:
        ids = self.older.pop(word, None)
        if ids is None:
            ids = self._split(word)
        if len(word) <= 64:
            if len(self.memo) >= MEMO_ENTRIES:
                self.older, self.memo = self.memo, {}
            self.memo[word] = ids
        return ids

    def _plain_text(self, text: str) -> str:
        """The text lower-cased, where that is what the normaliser does to it and makes no special token; else as it is."""
        if not text.isascii() and _BEYOND.search(text):
            return text
        low = text.lower()
        return text if any(x in low for x in self.special) else low

    def encode(self, text: str | None) -> np.ndarray:
        if not text:
            return np.empty(0, self.kind)
        if not self.wordwise or _ODD_SPACE.search(text):
            return np.frombuffer(self._whole(text), self.kind)
        get, miss = self.memo.get, self._word
        return np.frombuffer(b"".join([get(w) or miss(w) for w in self._plain_text(text).split()]), self.kind)


_ENCODERS: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


# ---------------------------------------------------------------- grammar


def _apart(pairs: np.ndarray, shift: int) -> np.ndarray:
    """Of pairs by falling frequency those whose places never overlap: no symbol is the left one of a chosen pair and the right one of another."""
    side: dict[int, int] = {}
    out = []
    for k, pair in enumerate(pairs.tolist()):
        a, b = pair >> shift, pair & (1 << shift) - 1
        if a == b:
            if a not in side:
                side[a] = 2
                out.append(k)
        elif side.get(a, 0) == 0 and side.get(b, 1) == 1:
            side[a], side[b] = 0, 1
            out.append(k)
    return pairs[out]


def compress_ids(ids: np.ndarray, least: int = LEAST_PLACES, pairs_a_round: int = 8192) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(terminals, rules as pairs, remaining symbols). Symbol k is the k-th terminal, then come the rules' symbols.

    A round counts all adjacent pairs that do not overlap their own like, goes through the frequent
    ones from the most frequent on, takes those that cannot overlap one already taken, and replaces them
    everywhere. The rest are counted anew in the next round. It ends when no pair has ``least`` places.
    """
    terminals = np.flatnonzero(np.bincount(ids)) if len(ids) else np.empty(0, np.int64)
    dense = np.zeros(int(terminals[-1]) + 1 if len(terminals) else 1, np.uint32)
    dense[terminals] = np.arange(len(terminals))
    seq = dense[ids]
    rules: list[np.ndarray] = []
    made = len(terminals)
    while len(seq) > least:
        wide = made > 1 << 16
        shift = 32 if wide else 16
        keys = (seq[:-1].astype(np.uint64) << np.uint64(32)) | seq[1:] if wide else (seq[:-1] << np.uint32(16)) | seq[1:]
        # In a run of one id every second pair overlaps the one before it.
        alike = np.flatnonzero(keys[1:] == keys[:-1]) + 1
        if len(alike):
            begins = np.concatenate(([True], alike[1:] != alike[:-1] + 1))
            alike = alike[(alike - np.maximum.accumulate(np.where(begins, alike, 0))) % 2 == 0]
        ordered = np.sort(np.delete(keys, alike) if len(alike) else keys)
        frequent = np.flatnonzero(ordered[least - 1 :] == ordered[: len(ordered) - least + 1])
        if not len(frequent):
            break
        first = np.flatnonzero(np.concatenate(([True], ordered[frequent[1:]] != ordered[frequent[:-1]])))
        pairs, counts = ordered[frequent[first]], np.diff(np.append(first, len(frequent)))
        chosen = _apart(pairs[np.argsort(-counts, kind="stable")[:pairs_a_round]], shift)
        left, right = (chosen >> chosen.dtype.type(shift)).astype(np.int64), (chosen & chosen.dtype.type((1 << shift) - 1)).astype(np.int64)
        is_left, is_right = np.zeros(made, bool), np.zeros(made, bool)
        is_left[left], is_right[right] = True, True
        able = is_left[seq[:-1]] & is_right[seq[1:]]
        able[alike] = False
        at = np.flatnonzero(able)
        by_key = np.argsort(chosen)
        found = np.minimum(np.searchsorted(chosen[by_key], keys[at]), len(chosen) - 1)
        number = by_key[found]
        same = chosen[number] == keys[at]
        at = at[same]
        seq[at] = made + number[same]
        stays = np.ones(len(seq), bool)
        stays[at + 1] = False
        seq = seq[stays]
        rules.append(np.stack((left, right), 1).astype(np.uint32))
        made += len(chosen)
    return terminals.astype(np.uint32), np.concatenate(rules) if rules else np.empty((0, 2), np.uint32), seq


def _ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """All positions of the given stretches in a row."""
    ends = np.cumsum(lengths)
    return np.repeat(starts - ends + lengths, lengths) + np.arange(int(ends[-1]) if len(ends) else 0)


class Grammar:
    """What every symbol expands to, laid out in one array."""

    def __init__(self, terminals: np.ndarray, rules: np.ndarray, lengths: np.ndarray | None = None):
        n = len(terminals)
        pairs = rules.astype(np.int64)
        self.lengths = np.ones(n + len(rules), np.int64)
        stages, done = [], 0
        # Stretches of rules that refer to what is done already only.
        reach = pairs.max(1, initial=0) - n + 1
        while done < len(rules):
            stop = done + int(np.argmax(np.append(reach[done:] > done, True)))
            stages.append((done, stop))
            self.lengths[n + done : n + stop] = self.lengths[pairs[done:stop]].sum(1)
            done = stop
        if lengths is not None and not np.array_equal(lengths, self.lengths[n:]):
            raise ValueError("expansion lengths do not fit the rules")
        self.starts = np.cumsum(self.lengths) - self.lengths
        self.flat = np.empty(int(self.lengths.sum()), np.uint32)
        self.flat[:n] = terminals
        for a, b in stages:
            self.flat[self.starts[n + a] : self.starts[n + b - 1] + self.lengths[n + b - 1]] = self.expand(pairs[a:b].ravel())

    def expand(self, symbols: np.ndarray) -> np.ndarray:
        return self.flat[_ragged(self.starts[symbols], self.lengths[symbols])]


def pack_block(doc_ids: list[int | None], docs: list[np.ndarray], least: int = LEAST_PLACES) -> bytes:
    ids = np.concatenate(docs) if docs else np.empty(0, np.uint32)
    terminals, rules, seq = compress_ids(ids, least)
    lengths = Grammar(terminals, rules).lengths
    kind = "<u2" if len(lengths) <= 1 << 16 else "<u4"
    parts = [seq[at : at + CHUNK_SYMBOLS] for at in range(0, len(seq), CHUNK_SYMBOLS)]
    chunks = [zlib.compress(part.astype(kind).tobytes(), 1) for part in parts]
    body = [
        struct.pack("<6I", len(docs), len(terminals), len(rules), len(seq), len(ids), len(chunks)),
        np.array([_NULL_ID if d is None else d for d in doc_ids], "<i8").tobytes(),
        *(np.array(x, "<u4").tobytes() for x in ([len(d) for d in docs], terminals, rules.ravel(), lengths[len(terminals) :], [len(c) for c in chunks], [int(lengths[part].sum()) for part in parts])),
    ]
    head = zlib.compress(b"".join(body), 1)
    return MAGIC + struct.pack("<I", len(head)) + head + b"".join(chunks)


class Block:
    """A payload's head; documents expand one by one, from the chunks they lie in, or all at once."""

    def __init__(self, payload: bytes):
        if payload[:4] != MAGIC:
            raise ValueError("not a block of this store")
        self.payload = payload
        size = struct.unpack_from("<I", payload, 4)[0]
        raw = zlib.decompress(payload[8 : 8 + size])
        n, t, r, self.n_symbols, self.n_ids, c = struct.unpack_from("<6I", raw)
        at = 24

        def part(kind: str, count: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(raw, kind, count, at)
            at += out.nbytes
            return out

        self.doc_ids = part("<i8", n)
        self.lengths = part("<u4", n).astype(np.int64)
        terminals, self.rules, self.rule_lengths = part("<u4", t), part("<u4", 2 * r).reshape(-1, 2), part("<u4", r)
        self.chunk_ends = 8 + size + np.cumsum(part("<u4", c), dtype=np.int64)
        self.chunk_starts = np.append(8 + size, self.chunk_ends[:-1])
        self.ids_until = np.cumsum(part("<u4", c), dtype=np.int64)
        self.kind = "<u2" if t + r <= 1 << 16 else "<u4"
        self.starts = np.cumsum(self.lengths) - self.lengths
        self.grammar = Grammar(terminals, self.rules, self.rule_lengths)
        self.inflated = 0

    def symbols(self, chunk: int) -> np.ndarray:
        self.inflated += 1
        return np.frombuffer(zlib.decompress(self.payload[self.chunk_starts[chunk] : self.chunk_ends[chunk]]), self.kind)

    def all_ids(self) -> np.ndarray:
        chunks = [self.grammar.expand(self.symbols(k)) for k in range(len(self.chunk_ends))]
        return np.concatenate(chunks) if chunks else np.empty(0, np.uint32)

    def document(self, k: int) -> np.ndarray:
        """Ids of the k-th document, from the chunks and symbols that overlap it only."""
        lo, hi = int(self.starts[k]), int(self.starts[k] + self.lengths[k])
        first, last = int(np.searchsorted(self.ids_until, lo, "right")), int(np.searchsorted(self.ids_until, hi, "left"))
        out = []
        for chunk in range(first, last + 1 if hi > lo else first):
            symbols = self.symbols(chunk)
            ends = np.cumsum(self.grammar.lengths[symbols]) + (self.ids_until[chunk - 1] if chunk else 0)
            a, b = int(np.searchsorted(ends, lo, "right")), int(np.searchsorted(ends, hi, "left"))
            skip = max(0, lo - int(ends[a] - self.grammar.lengths[symbols[a]]))
            out.append(self.grammar.expand(symbols[a : b + 1])[skip:])
        return np.concatenate(out)[: hi - lo] if out else np.empty(0, np.uint32)


# ---------------------------------------------------------------- Spark


def write_store(docs: DataFrame, path: str, vocabulary: str, end_id: int, key: str = "doc_id", text: str = "text") -> None:
    """Encode and write all documents in ascending key order; one shuffle by range of the key."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(vocabulary)
        end = np.array([end_id], enc.kind)
        shard = TaskContext.get().partitionId()
        keys: list = []
        held: list[np.ndarray] = []
        size = number = before = 0

        def close() -> pa.RecordBatch:
            known = [k for k in keys if k is not None]
            return pa.RecordBatch.from_pydict(
                {
                    "shard": pa.array([shard], pa.int32()), "block": pa.array([number], pa.int32()), "min_id": pa.array([min(known, default=None)], pa.int64()), "max_id": pa.array([max(known, default=None)], pa.int64()),
                    "n_docs": pa.array([len(keys)], pa.int64()), "n_ids": pa.array([size], pa.int64()), "ids_before": pa.array([before], pa.int64()),
                    "payload": pa.array([pack_block(keys, held)], pa.binary()),
                }
            )

        for batch in batches:
            for k, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = np.concatenate((enc.encode(t), end))
                keys.append(k)
                held.append(ids)
                size += len(ids)
                if size >= BLOCK_IDS:
                    yield close()
                    before, number, size = before + size, number + 1, 0
                    keys, held = [], []
        if keys:
            yield close()

    ordered = docs.select(F.col(key).cast("bigint").alias(key), text).repartitionByRange(key).sortWithinPartitions(key, text)
    ordered.mapInArrow(run, "shard int, block int, min_id bigint, max_id bigint, n_docs bigint, n_ids bigint, ids_before bigint, payload binary").write.mode("overwrite").option("compression", "none").parquet(path)


def shard_offsets(spark: SparkSession, path: str) -> dict[int, int]:
    """Ids before each shard. One number a shard, as many as the writing shuffle had partitions."""
    totals = spark.read.parquet(path).groupBy("shard").agg(F.sum("n_ids").alias("n")).orderBy("shard").collect()
    out, at = {}, 0
    for row in totals:
        out[row.shard] = at
        at += row.n
    return out


def read_index(spark: SparkSession, path: str, key: str = "doc_id") -> DataFrame:
    """Per stored document: its key, ids before it, number of ids, CRC-32 of the ids as uint32."""
    ship(spark)
    offsets = shard_offsets(spark, path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, before, payload in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                block = Block(payload)
                ids = block.all_ids().astype("<u4")
                starts, ends = block.starts, block.starts + block.lengths
                crc = [zlib.crc32(ids[a:b]) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(block.doc_ids, pa.int64(), mask=block.doc_ids == _NULL_ID), pa.array(starts + before + offsets[shard]), pa.array(block.lengths), pa.array(crc, pa.int64())],
                    names=[key, "start", "n_tokens", "ids_crc32"],
                )

    return spark.read.parquet(path).select("shard", "ids_before", "payload").mapInArrow(run, f"`{key}` bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def read_documents(spark: SparkSession, path: str, wanted: list[int], key: str = "doc_id") -> DataFrame:
    """Random access: the ids of the wanted documents. Blocks out of range are skipped by the scan."""
    ship(spark)
    asked = sorted(set(wanted))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for payload in batch.column(0).to_pylist():
                block = Block(payload)
                at = np.flatnonzero(np.isin(block.doc_ids, asked))
                if len(at):
                    yield pa.RecordBatch.from_arrays([pa.array(block.doc_ids[at]), pa.array([block.document(int(k)).tolist() for k in at], pa.list_(pa.int64()))], names=[key, "ids"])

    reach = F.lit(False)
    for d in asked:
        reach = reach | ((F.col("min_id") <= d) & (F.col("max_id") >= d))
    return spark.read.parquet(path).where(reach).select("payload").mapInArrow(run, f"`{key}` bigint, ids array<bigint>")
