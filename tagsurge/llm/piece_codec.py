"""Merge-type subword encoding by a prefix table, and decoding, for a sentencepiece BPE model.

For every prefix of a string the encoding of that prefix ends in one unique token. Walking an
Aho-Corasick automaton over the string gives, at each position, the tokens that end there; the one
whose pair with the last token of the prefix before it is *compatible* (the two stay apart when the
concatenation is encoded) is that unique token. The ids then follow from the table backwards.
No merge queue is needed, and the work is linear in the text.

Texts are first cut where no vocabulary piece contains the two adjacent characters: no merge can
cross such a place, so the parts are encoded independently and their encodings are kept in a
bounded per-worker memo. Whole texts are always encoded, of any length.

Defined results: a null text counts as empty; an empty text has no ids and decodes to "".
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame

from tagsurge.llm.common import ship, worker_of

#: Chunks and parts remembered in each of two generations, and pairs judged: the older goes when the newer is full.
MEMO_ENTRIES, PAIR_ENTRIES = 300_000, 300_000
MEMO_CHARS = 64
#: Between a remembered chunk's ids and the text they decode to, where that is not the chunk.
_DECODED = "\0"
_SPACE = "▁"


class PieceCodec:
    """Encoder and decoder over the vocabulary and scores of a sentencepiece BPE model file."""

    def __init__(self, path: str):
        model = sentencepiece.SentencePieceProcessor(model_file=path)
        size = model.get_piece_size()
        self.pieces = [model.id_to_piece(i) for i in range(size)]
        special = [model.is_control(i) or model.is_unknown(i) for i in range(size)]
        self.byte_ids = {int(p[3:5], 16): i for i, p in enumerate(self.pieces) if model.is_byte(i)}
        self.id_bytes = {i: b for b, i in self.byte_ids.items()}
        self.silent = {i for i in range(size) if model.is_control(i)}
        self.unknown = model.unk_id()
        normal = [i for i in range(size) if not special[i] and not model.is_byte(i)]
        self.ids = {self.pieces[i]: i for i in normal}
        self.pairs = {p[k : k + 2] for p in self.ids for k in range(len(p) - 1)}
        # Merge order: higher score merges earlier; single characters exist from the start.
        order = sorted((i for i in normal if len(self.pieces[i]) > 1), key=lambda i: (-model.get_score(i), i))
        self.rank = {i: 0 for i in normal if len(self.pieces[i]) == 1}
        self.rank |= {i: r for r, i in enumerate(order, 1)}
        self.halves: dict[int, tuple[int, int]] = {}
        self.automaton = ahocorasick.Automaton()
        reach = []
        for i in sorted(self.rank, key=self.rank.get):
            if len(self.pieces[i]) == 1:
                reach.append(i)
                self.automaton.add_word(self.pieces[i], (i, 1))
        self._add_merged(order)
        self.automaton.make_automaton()
        self.forget()

    def forget(self) -> None:
        """Drop what is remembered of texts; the model stays."""
        self.stays: dict[int, bool] = {}
        self.memo: dict[str, str] = {}
        self.older_memo: dict[str, str] = {}
        self.parts: dict[str, list[int]] = {}
        self.older_parts: dict[str, list[int]] = {}

    def _add_merged(self, order: list[int]) -> None:
        """Find each piece's last merge; a piece that no merge can make is left out."""
        made = {self.pieces[i] for i in self.rank if self.rank[i] == 0}
        for i in order:
            text = self.pieces[i]
            for cut in range(1, len(text)):
                left, right = text[:cut], text[cut:]
                if left in made and right in made:
                    a, b = self.ids[left], self.ids[right]
                    if self._apart(a, b, self.rank[i]):
                        self.halves[i] = (a, b)
                        made.add(text)
                        self.automaton.add_word(text, (i, len(text)))
                        break

    def _apart(self, a: int, b: int, limit: int = 1 << 60) -> bool:
        """Whether tokens a, b stay apart until merge number ``limit`` when their texts meet.

        Takes the two tokens' merges back, latest first, and looks at each pair that was adjacent
        at the border: it must not have merged before one of the two was merged into its parent.
        """
        rank, ids, pieces, halves = self.rank, self.ids, self.pieces, self.halves
        while True:
            joint = ids.get(pieces[a] + pieces[b])
            if joint is not None and rank[joint] < limit and rank[joint] > 0:
                return False
            ra, rb = rank[a], rank[b]
            if ra == 0 and rb == 0:
                return True
            if ra > rb:
                limit, a = ra, halves[a][1]
            else:
                limit, b = rb + 1, halves[b][0]

    def _encode_part(self, part: str) -> list[int]:
        """Ids of a part inside which every adjacent character pair occurs in some piece."""
        n = len(part)
        last = [-1] * (n + 1)
        last[0] = 0
        stays, starts = self.stays, [0] * (n + 1)
        for end, token, length in self._matches(part):
            if last[end] < 0:
                start = end - length
                before = last[start]
                if start:
                    ok = stays.get(before << 20 | token)
                    if ok is None:
                        ok = self._judge(before, token)
                    if not ok:
                        continue
                last[end] = token
                starts[end] = start
        if last[n] < 0:
            return [i for b in part.encode("utf-8", "replace") for i in (self.byte_ids.get(b, self.unknown),)]
        out = []
        while n:
            out.append(last[n])
            n = starts[n]
        out.reverse()
        return out

    def _matches(self, part: str):
        return [(end + 1, token, length) for end, (token, length) in self.automaton.iter(part)]

    def _judge(self, before: int, token: int) -> bool:
        """Compatibility of a pair, remembered. A prefix without a last token is no start."""
        if before < 0:
            return False
        if len(self.stays) >= PAIR_ENTRIES:
            self.stays.clear()
        ok = self.stays[before << 20 | token] = self._apart(before, token)
        return ok

    def _cuts(self, chunk: str) -> list[str]:
        pairs = self.pairs
        at = [k for k in range(1, len(chunk)) if chunk[k - 1 : k + 1] not in pairs]
        return [chunk[i:j] for i, j in zip([0, *at], [*at, len(chunk)], strict=True)] if at else [chunk]

    def _part(self, part: str, alone: bool = False) -> list[int]:
        """A part that is a piece itself is its own encoding; others are walked and remembered, a chunk of one part as that chunk."""
        whole = self.ids.get(part)
        if whole is not None and (whole in self.halves or len(part) == 1):
            return [whole]
        ids = self.parts.get(part)
        if ids is None:
            if len(self.parts) >= MEMO_ENTRIES:
                self.older_parts, self.parts = self.parts, {}
            ids = self.older_parts.pop(part, None) or self._encode_part(part)
            if len(part) <= MEMO_CHARS and not alone:
                self.parts[part] = ids
        return ids

    def _entry(self, key: str) -> str:
        """Ids as text of one space-led chunk, and behind a mark the decoded text if that is not the chunk itself."""
        if len(self.memo) >= MEMO_ENTRIES:
            self.older_memo, self.memo = self.memo, {}
        entry = self.older_memo.pop(key, None)
        if entry:
            self.memo[key] = entry
            return entry
        chunk = _SPACE + key
        cuts = self._cuts(chunk)
        ids = self._part(cuts[0], True) if len(cuts) == 1 else [i for part in cuts for i in self._part(part)]
        decoded = self.decode(ids, first=False)
        entry = ",".join(map(str, ids))
        if decoded != " " + key:
            entry += _DECODED + decoded
        if len(key) <= MEMO_CHARS:
            self.memo[key] = entry
        return entry

    def entries(self, text: str | None) -> tuple[list[str], list[str]]:
        """The chunks of a text and what each encodes to."""
        if not text:
            return [], []
        if _SPACE in text or "  " in text or text[0] == " " or text[-1] == " ":
            keys = [m[1:] for m in _RUNS.findall(_SPACE + text.replace(" ", _SPACE))]
        else:
            keys = text.split(" ")
        get, miss = self.memo.get, self._entry
        return keys, [get(k) or miss(k) for k in keys]

    def encode(self, text: str | None) -> list[int]:
        return list(map(int, self._joined(self.entries(text)[1])[0].split(","))) if text else []

    @staticmethod
    def _joined(found: list[str]) -> tuple[str, bool]:
        """Ids of all entries as text, and whether one of them decodes to something else than its chunk."""
        ids = ",".join(found)
        odd = _DECODED in ids
        return ",".join([e.partition(_DECODED)[0] for e in found]) if odd else ids, odd

    def digest(self, text: str | None) -> tuple[int, str, str]:
        """Number of ids, SHA-256 of the ids as text, SHA-256 of what they decode to."""
        keys, found = self.entries(text)
        ids, odd = self._joined(found)
        if odd:
            parts = [e.partition(_DECODED) for e in found]
            whole = "".join([p[2] if p[1] else " " + k for k, p in zip(keys, parts, strict=True)])
            whole = whole[1:] if whole[:1] == " " else whole
        else:
            whole = " ".join(keys)
        return ids.count(",") + 1 if found else 0, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(whole.encode("utf-8", "replace")).hexdigest()

    def decode(self, ids, first: bool = True) -> str:
        """Text of ids: pieces joined, byte pieces as UTF-8, the space put before the text removed."""
        if not first and self.id_bytes.keys().isdisjoint(ids) and self.silent.isdisjoint(ids) and self.unknown not in ids:
            pieces = self.pieces
            return "".join([pieces[i] for i in ids]).replace(_SPACE, " ")
        out, held = [], bytearray()
        for i in ids:
            if i in self.id_bytes:
                held.append(self.id_bytes[i])
                continue
            if held:
                out.append(_utf8(held))
                held = bytearray()
            if i in self.silent:
                continue
            piece = " ⁇ " if i == self.unknown else self.pieces[i]
            if first and not out and piece[:1] == _SPACE:
                piece = piece[1:]
                first = False
            out.append(piece)
        if held:
            out.append(_utf8(held))
        return "".join(out).replace(_SPACE, " ")


_RUNS = re.compile(f"{_SPACE}+[^{_SPACE}]*")


def _utf8(held: bytearray) -> str:
    """Each byte that is no part of a valid character becomes one replacement character."""
    out, k = [], 0
    data = bytes(held)
    while k < len(data):
        for size in (1, 2, 3, 4):
            try:
                out.append(data[k : k + size].decode("utf-8"))
                k += size
                break
            except UnicodeDecodeError:
                continue
        else:
            out.append("�")
            k += 1
    return "".join(out)


_CODECS: dict[str, PieceCodec] = {}


def _forget() -> None:
    for c in _CODECS.values():
        c.forget()


def codec(path: str) -> PieceCodec:
    """One codec a worker process and model file; other operators' tasks there make it forget the texts."""
    worker_of("piece_codec", _forget)
    if path not in _CODECS:
        _CODECS[path] = PieceCodec(path)
    return _CODECS[path]


def encode_pieces(docs: DataFrame, path: str, text: str = "text", out: str = "ids") -> DataFrame:
    """All columns of ``docs`` but ``out``, with the ids of each whole text and, as ``n_tokens``, their number."""
    ship(docs.sparkSession)
    keep = [c for c in docs.columns if c not in (out, "n_tokens")]
    schema = docs.select(*[docs[c] for c in keep])
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema.schema.fields)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for batch in batches:
            ids = [c.encode(t) for t in batch.column(keep.index(text)).to_pylist()]
            cols = [batch.column(k) for k in range(len(keep))]
            cols += [pa.array(ids, pa.list_(pa.int32())), pa.array([len(x) for x in ids], pa.int64())]
            yield pa.RecordBatch.from_arrays(cols, names=[*keep, out, "n_tokens"])

    return schema.mapInArrow(run, f"{kinds}, `{out}` array<int>, n_tokens bigint")


def decode_pieces(encoded: DataFrame, path: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """The inverse: all columns and the text that the ids decode to."""
    ship(encoded.sparkSession)
    keep = [c for c in encoded.columns if c != out]
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in encoded.schema.fields if f.name != out)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for batch in batches:
            texts = [c.decode(x or []) for x in batch.column(keep.index(ids)).to_pylist()]
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(len(keep))], pa.array(texts, pa.string())], names=[*keep, out])

    return encoded.select(*keep).mapInArrow(run, f"{kinds}, `{out}` string")


def round_trip(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, ids, n_tokens, decoded) a document, encoded and decoded in one pass: one codec a worker, few rows at a time."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for batch in batches:
            for at in range(0, len(batch), 256):
                part = batch.slice(at, 256)
                ids = [c.encode(t) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array([len(x) for x in ids], pa.int64()), pa.array([c.decode(x) for x in ids], pa.string())],
                    names=[key, "ids", "n_tokens", "decoded"],
                )

    return docs.select(key, text).mapInArrow(run, f"`{key}` {docs.schema[key].dataType.simpleString()}, ids array<int>, n_tokens bigint, decoded string")


def round_trip_digests(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Encode, decode and digest in one pass, so that ids need not travel: the contract's columns."""
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for batch in batches:
            n, ids, decoded = [], [], []
            for t in batch.column(1).to_pylist():
                for column, value in zip((n, ids, decoded), c.digest(t), strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())],
                names=[key, "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return docs.select(key, text).mapInArrow(run, f"`{key}` bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
