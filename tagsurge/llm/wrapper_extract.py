"""Main text of web pages by wrappers inferred for each host.

A page is a stream of tags and text slots. Repeats in it are folded into groups, ``(li a # /a /li)+``;
what is left of a page is its skeleton, and pages of a template share few skeletons however long
their lists are. All distinct skeletons of a host are aligned one after the other, in parts of ``SKELETONS_A_TASK``
whose expressions are then aligned with each other, into a union-free
regular expression: items that all share are required, items that some lack become optional
groups, items that repeat anywhere become repeated groups, text becomes slots. Every skeleton is
then matched against the expression, so that the texts of all pages meet in its slots; a slot with
the same text on ``LEAST_PAGES`` or more pages of different text, and no other text anywhere, is
the template's. Slots that vary, and those too rare to tell, are the page's.

Extraction takes the page's slots below the content roots (the host's articles, else its main
elements, else the whole page) and outside what tag names, roles and class words set apart: menus,
headers, footers, sidebars, notices, adverts, forms, scripts, styles and comments.

Only outlines and digests of constant slots are shuffled, pre-aggregated by host and skeleton; matching is done a skeleton
at a time wherever it lies, and the slots' texts meet in counts by host and slot. Roots and
template slots join their pages by broadcast while their total size is below ``BROADCAST_BYTES``
and by a shuffle join that AQE can split beyond it.

Defined results: null or empty html gives an empty text; a page without a usable host shares the
wrapper of the empty host; a page that lacks its host's roots is read by the rules alone.
"""

from __future__ import annotations

import hashlib
import html as entities
import json
import re
from bisect import bisect_right
from collections import defaultdict
from collections.abc import Iterator
from difflib import SequenceMatcher
from itertools import count

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagsurge.llm.common import discard, materialise, ship, unused

BROADCAST_BYTES = 8 << 20
#: Longest group of tokens that folding looks for.
LONGEST_GROUP = 12
#: Skeletons of a host that one task aligns, the commonest of a part first.
SKELETONS_A_TASK = 256
#: So many pages of different text must agree in a slot before it counts as the template's.
LEAST_PAGES = 3

_TOKEN = re.compile(
    r"<!--.*?(?:-->|\Z)"
    r"|<(?P<raw>script|style|noscript|template|iframe|svg|textarea|title|select|object)\b[^>]*+>.*?(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/)?(?P<name>[a-zA-Z][a-zA-Z0-9:-]*)(?P<rest>(?:[^>\"']++|\"[^\"]*\"|'[^']*'|[\"'])*?)(?:>|\Z)"
    r"|<[!?/][^>]*(?:>|\Z)"
    r"|(?P<text>[^<]+|<)",
    re.S | re.I,
)
_ATTRIBUTE = re.compile(r"\b(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?", re.I)
#: Class names lose what has a meaning in skeletons.
_PLAIN = str.maketrans("()+#", "____")
_WORD = re.compile(r"[a-z]+|[0-9]+", re.I)

_INLINE = frozenset("a abbr acronym b bdi bdo big cite code del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr data".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
_APART = frozenset("nav header footer aside form head button menu dialog".split())
_LEAVES = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd pre blockquote td th tr tbody thead table ul ol dl figcaption figure".split())
_APART_WORDS = frozenset("ad ads advert adverts advertisement advertising banner sponsor sponsored promo sidebar menu nav navigation navbar breadcrumb breadcrumbs footer masthead comment comments respond notice cookie cookies consent gdpr popup modal newsletter subscribe related share sharing social widget disqus".split())
_APART_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu".split())
#: A block start closes an open paragraph; these close an open element of their own kind.
_CLOSES_OWN = frozenset("p li dt dd tr td th option".split())


def _marks(name: str, rest: str) -> tuple[str, bool]:
    """(token with its classes, whether the element stands apart from the main text)."""
    label, apart = name, name in _APART
    if rest and not rest.isspace():
        for kind, value in _ATTRIBUTE.findall(rest):
            kind, value = kind.lower(), value.strip("\"'").lower()
            words = _WORD.findall(value)
            if kind == "class":
                label += "".join(f".{w}" for w in sorted(set(value.split())))
            if kind in ("class", "id") and not _APART_WORDS.isdisjoint(words):
                apart = True
            elif kind == "role" and not _APART_ROLES.isdisjoint(words) or kind == "hidden" or kind == "aria-hidden" and value == "true" or kind == "style" and "display:none" in value.replace(" ", ""):
                apart = True
    return label, apart


class _Walk:
    """Events of a page: ('open'|'close', token), ('text', string), ('gap', '') with the open containers."""

    def __init__(self, page: str):
        self.page = page
        self.names: list[str] = []
        self.labels: list[str] = []
        self.apart: list[bool] = []
        self.links = 0

    def __iter__(self) -> Iterator[tuple[str, str]]:
        for m in _TOKEN.finditer(self.page):
            text, name = m["text"], m["name"]
            if text is not None:
                yield "text", text
            elif name:
                name = name.lower()
                if m["end"]:
                    if name == "a":
                        self.links = max(0, self.links - 1)
                    if name in _INLINE:
                        yield "inline", f"/{name}"
                    elif name in _VOID and name != "br":
                        yield "gap", ""
                    elif name == "br":
                        yield "inline", "br"
                    else:
                        if name in self.names:
                            while self.names.pop() != name:
                                self._drop()
                            self._drop()
                        yield "close", f"/{name}"
                elif name in _VOID:
                    yield ("inline", name) if name in ("br", "wbr", "img", "input") else ("gap", "")
                elif name in _INLINE:
                    self.links += name == "a"
                    yield "inline", name
                else:
                    if self.names and self.names[-1] == "p":
                        self._pop()
                    if name in _CLOSES_OWN and self.names and self.names[-1] == name:
                        self._pop()
                    label, apart = _marks(name, m["rest"])
                    if name == "header" and any(x in ("article", "main") for x in self.names):
                        apart = False
                    if not m["rest"].endswith("/"):
                        self.names.append(name)
                        self.labels.append(label)
                        self.apart.append(apart or bool(self.apart and self.apart[-1]))
                    yield "open", label

    def _pop(self) -> None:
        self.names.pop()
        self._drop()

    def _drop(self) -> None:
        self.labels.pop()
        self.apart.pop()

    def hidden(self) -> bool:
        return bool(self.apart) and self.apart[-1]

    def path(self) -> str:
        """Open containers, without the leaf blocks at the end."""
        n = len(self.labels)
        while n and self.names[n - 1] in _LEAVES:
            n -= 1
        return "/".join(self.labels[:n])


def fold_slots(tokens: list[str]) -> tuple[list[str], list[list[tuple[int, int]]]]:
    """Folded tokens and, for each, (slot inside it, running number of the text) of the texts it covers."""
    widths = [int(t == "#") for t in tokens]
    numbers = count()
    covers = [[(0, next(numbers))] if w else [] for w in widths]
    for size in range(1, LONGEST_GROUP + 1):
        out: list[str] = []
        held, wide = [], []
        k = 0
        while k < len(tokens):
            group = tokens[k : k + size]
            n = 1
            while tokens[k + n * size : k + (n + 1) * size] == group and len(group) == size:
                n += 1
            if n > 1:
                body = " ".join(group)
                out.append(body if size == 1 and body.endswith("+") else f"({body})+")
                starts = [sum(widths[k : k + j]) for j in range(size)]
                held.append([(starts[j] + slot, text) for r in range(n) for j in range(size) for slot, text in covers[k + r * size + j]])
                wide.append(sum(widths[k : k + size]))
                k += n * size
            else:
                out.append(tokens[k])
                held.append(covers[k])
                wide.append(widths[k])
                k += 1
        tokens, covers, widths = out, held, wide
    return tokens, covers


def fold(tokens: list[str]) -> list[str]:
    """Replace neighbouring repeats of a group by the group with a plus, shortest groups first."""
    return fold_slots(tokens)[0]


class _Texts:
    """Numbers the text slots of a page: neighbouring texts with no tag but inline ones between are one."""

    def __init__(self):
        self.number, self.open = -1, False

    def see(self, kind: str, what: str) -> int:
        if kind == "text" and not self.open and not what.isspace():
            self.number, self.open = self.number + 1, True
        elif kind in ("open", "close"):
            self.open = False
        return self.number


def slotted(page: str | None) -> tuple[str, list[int], list[str], dict[str, tuple[int, int]]]:
    """(skeleton, slot in it of each text, the texts outside what stands apart or '', mass as of outline)."""
    tokens: list[str] = []
    texts: list[list[str]] = []
    mass: dict[str, list[int]] = defaultdict(lambda: [0, 0])
    walk, numbers = _Walk(page or ""), _Texts()
    for kind, what in walk:
        number = numbers.see(kind, what)
        if kind == "text":
            size = len(what.strip())
            if size:
                if number == len(texts):
                    tokens.append("#")
                    texts.append([])
                if not walk.hidden():
                    texts[number].append(what)
                    cell = mass[walk.path()]
                    cell[0] += size
                    cell[1] += size if walk.links else 0
        elif kind in ("open", "close"):
            tokens.append(what.translate(_PLAIN))
    folded, covers = fold_slots(tokens)
    slots, first = [0] * len(texts), 0
    for cover in covers:
        for slot, text in cover:
            slots[text] = first + slot
        first += 1 + max((slot for slot, _ in cover), default=-1)
    return " ".join(folded), slots, [" ".join("".join(t).split()) for t in texts], {p: (a, b) for p, (a, b) in mass.items()}


def outline(page: str | None) -> tuple[str, dict[str, tuple[int, int]]]:
    """(skeleton, container path -> (characters of text, of them in links) outside what stands apart)."""
    skeleton, _, _, mass = slotted(page)
    return skeleton, mass


def digest(text: str) -> int:
    return int.from_bytes(hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "big", signed=True)


Item = tuple[str, bool, bool]


def _bare(token: str) -> tuple[str, bool]:
    return (token[1:-2] if token.startswith("(") else token[:-1], True) if token.endswith("+") else (token, False)


def _items(skeleton: str) -> list[Item]:
    out, depth, held = [], 0, []
    for part in skeleton.split(" ") if skeleton else []:
        held.append(part)
        depth += part.count("(") - part.count(")")
        if depth == 0:
            body, repeated = _bare(" ".join(held))
            out.append((body, repeated, False))
            held = []
    return out


def align(wrapper: list[Item], sample: list[Item]) -> list[Item]:
    """The wrapper generalised to cover the sample: (body, repeated, optional) items in order."""
    out: list[Item] = []
    a, b = [x[0] for x in wrapper], [x[0] for x in sample]
    for kind, i, j, k, m in SequenceMatcher(None, a, b, autojunk=False).get_opcodes():
        if kind == "equal":
            out += [(x[0], x[1] or y[1], x[2] or y[2]) for x, y in zip(wrapper[i:j], sample[k:m], strict=True)]
        else:
            out += [(body, repeated, True) for body, repeated, _ in [*wrapper[i:j], *sample[k:m]]]
    return out


def infer(skeletons: list[str]) -> list[Item]:
    """Align skeletons one after the other, the commonest first."""
    wrapper: list[Item] = []
    for n, skeleton in enumerate(skeletons):
        wrapper = align(wrapper, _items(skeleton)) if n else _items(skeleton)
    return wrapper


def match(wrapper: list[Item], items: list[Item]) -> list[int] | None:
    """The place in the wrapper of each item of a page, with no required place left out; None where it does not fit."""
    places: dict[str, list[int]] = defaultdict(list)
    for k, (body, _, _) in enumerate(wrapper):
        places[body].append(k)
    required = [k for k, x in enumerate(wrapper) if not x[2]]

    def choices(n: int, last: int) -> Iterator[int]:
        found = places.get(items[n][0], [])
        r = bisect_right(required, last)
        end = required[r] if r < len(required) else len(wrapper)
        return iter(found[bisect_right(found, last) : bisect_right(found, end)])

    if not items:
        return None if required else []
    path: list[int] = []
    open_choices, failed = [choices(0, -1)], set()
    while open_choices:
        k = next((k for k in open_choices[-1] if (len(path), k) not in failed), None)
        if k is None:
            open_choices.pop()
            if path:
                failed.add((len(path) - 1, path.pop()))
        elif len(path) + 1 < len(items):
            path.append(k)
            open_choices.append(choices(len(path), k))
        elif not required or k >= required[-1]:
            return [*path, k]
    return None


def matched_slots(wrapper: list[Item], skeleton: str) -> list[tuple[int, int]]:
    """For each text slot of a skeleton the wrapper's item it falls in and its number there; empty where the skeleton does not fit."""
    items = _items(skeleton)
    found = match(wrapper, items)
    if found is None:
        return []
    return [(k, j) for k, (body, _, _) in zip(found, items, strict=True) for j in range(sum(t.strip("()+") == "#" for t in body.split(" ")))]


def expression(wrapper: list[Item]) -> str:
    """The wrapper as a regular expression over tags and #, its text slots."""
    return " ".join(f"({body}){'+' if repeated else ''}{'?' if optional else ''}" if repeated or optional else body for body, repeated, optional in wrapper)


def content_roots(wrapper: list[Item], mass: dict[str, tuple[int, int]]) -> list[str]:
    """Paths of the host's articles, else of its main elements; none where the whole page counts."""
    tags = {t.lstrip("(").split(".")[0] for body, _, _ in wrapper for t in body.split(" ")}
    for kind in ("article", "main"):
        roots = {"/".join(parts[: k + 1]) for p in mass for parts in [p.split("/")] for k, x in enumerate(parts) if x.split(".")[0] == kind and not any(y.split(".")[0] == kind for y in parts[:k])}
        if kind in tags and roots:
            return sorted(roots)
    return []


def main_text(page: str | None, roots: list[str], template: frozenset[int] = frozenset()) -> str:
    """The page's blocks below the roots without the template's slots, each on a line."""
    if not page:
        return ""
    dropped = frozenset(n for n, slot in enumerate(slotted(page)[1]) if slot in template) if template else template
    if roots:
        found = _blocks(page, roots, dropped)
        if found is not None:
            return found
    return _blocks(page, [], dropped) or ""


def _blocks(page: str, roots: list[str], dropped: frozenset[int]) -> str | None:
    """None where no root occurs. The path is compared only when the containers change."""
    blocks: list[str] = []
    held: list[str] = []
    walk, numbers = _Walk(page), _Texts()
    seen = not roots
    inside = not roots

    def close() -> None:
        if held:
            block = " ".join(entities.unescape("".join(held)).split())
            if block:
                blocks.append(block)
            held.clear()

    for kind, what in walk:
        number = numbers.see(kind, what) if dropped else -1
        if kind == "text":
            if inside and number not in dropped and not walk.hidden():
                held.append(what)
        elif kind == "inline":
            if what == "br":
                held.append(" ") if held else None
        else:
            close()
            if roots and kind != "gap":
                path = "/".join(walk.labels) + "/"
                inside = any(path.startswith(r + "/") for r in roots)
                seen = seen or inside
    close()
    return "\n".join(blocks) if seen else None


# ---------------------------------------------------------------- Spark


def host_of(url):
    """Host of a url column, lower-cased; empty where there is none."""
    return F.coalesce(F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1)), F.lit(""))


def outlines_of(pages: DataFrame, url: str = "url", page: str = "html") -> DataFrame:
    """(host, kind, what, a, b, constant): skeletons (s) with the pages that have them and their constant slots, container paths (m) with their text."""
    ship(pages.sparkSession)

    def outlines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sums: dict[tuple[str, str, str], list[int]] = defaultdict(lambda: [0, 0])
            slots: dict[tuple[str, str, int], list[int]] = {}
            for host, p in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                skeleton, places, texts, mass = slotted(p)
                for kind, name, (a, b) in [("s", skeleton, (1, 0)), *(("m", k, v) for k, v in mass.items())]:
                    cell = sums[host, kind, name]
                    cell[0] += a
                    cell[1] += b
                bit = 1 << digest("\n".join(texts)) % 63
                for place, text in zip(places, texts, strict=True):
                    if not text:
                        continue
                    d = digest(text)
                    cell = slots.setdefault((host, skeleton, place), [d, d, 0])
                    cell[0], cell[1], cell[2] = min(cell[0], d), max(cell[1], d), cell[2] | bit
            rows = [(*key, None, a, b, None, None, None) for key, (a, b) in sums.items()]
            rows += [(host, "s", skeleton, place, 0, 0, *cell) for (host, skeleton, place), cell in slots.items()]
            cols = list(zip(*rows, strict=True)) or [[]] * 9
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.string()] * 3 + [pa.int32()] + [pa.int64()] * 5, strict=True)], names=["host", "kind", "what", "slot", "a", "b", "low", "high", "bits"])

    found = pages.select(host_of(F.col(url)).alias("host"), F.col(page).alias("page")).mapInArrow(outlines, "host string, kind string, what string, slot int, a bigint, b bigint, low bigint, high bigint, bits bigint")
    each = found.groupBy("host", "kind", "what", "slot").agg(F.sum("a").alias("a"), F.sum("b").alias("b"), F.min("low").alias("low"), F.max("high").alias("high"), F.bit_or("bits").alias("bits"))
    same = F.when(F.col("low") == F.col("high"), F.concat_ws(" ", F.col("slot").cast("string"), F.col("low").cast("string"), F.col("bits").cast("string")))
    return materialise(each.groupBy("host", "kind", "what").agg(F.sum("a").alias("a"), F.sum("b").alias("b"), F.collect_list(same).alias("constant")), "outlines")


def infer_wrappers(summed: DataFrame, skeletons_a_task: int | None = None) -> DataFrame:
    """(host, pages, items as JSON, expression, roots array<string>) of every host, from :func:`outlines_of` all its pages."""
    most = SKELETONS_A_TASK if skeletons_a_task is None else skeletons_a_task

    def align_part(key, rows):
        import pandas as pd

        rows = rows.sort_values(["a", "what"], ascending=[False, True])
        return pd.DataFrame({"host": [key[0]], "part": [key[1]], "pages": [int(rows.a.sum())], "items": [json.dumps(infer(rows.what.tolist()))]})

    def align_parts(key, rows):
        import pandas as pd

        rows = rows.sort_values(["pages", "part"], ascending=[False, True])
        wrapper: list[Item] = []
        for n, items in enumerate(rows["items"]):
            part = [tuple(x) for x in json.loads(items)]
            wrapper = align(wrapper, part) if n else part
        return pd.DataFrame({"host": [key[0]], "pages": [int(rows.pages.sum())], "items": [json.dumps(wrapper)], "expression": [expression(wrapper)]})

    def roots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [content_roots([tuple(x) for x in json.loads(i)], dict.fromkeys(p or [], (0, 0))) for i, p in zip(batch.column(2).to_pylist(), batch.column(4).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(out, pa.list_(pa.string()))], names=["host", "pages", "items", "expression", "roots"])

    skeletons = summed.where("kind = 's'").select("host", "what", "a")
    shares = skeletons.groupBy("host").agg(F.ceil(F.count("*") / most).alias("parts"))
    dealt = skeletons.join(shares, "host").withColumn("part", F.pmod(F.xxhash64("what"), F.col("parts"))).drop("parts")
    parts = dealt.groupBy("host", "part").applyInPandas(align_part, "host string, part bigint, pages bigint, items string")
    whole = parts.groupBy("host").applyInPandas(align_parts, "host string, pages bigint, items string, expression string")
    paths = summed.where("kind = 'm'").groupBy("host").agg(F.collect_list("what").alias("paths"))
    return whole.join(paths, "host", "left").select("host", "pages", "items", "expression", "paths").mapInArrow(roots, "host string, pages bigint, items string, expression string, roots array<string>")


def template_slots(summed: DataFrame, wrappers: DataFrame) -> DataFrame:
    """(host, skeleton digest, slots): the slots of each skeleton that the template fills.

    Every skeleton is matched against its host's expression; a slot of the expression is the template's when all texts in it
    are one and ``LEAST_PAGES`` pages of different text have it.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, wrapper = None, []
        for batch in batches:
            rows: list[tuple] = []
            for host, skeleton, constant, items in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                if items != known:
                    known, wrapper = items, [tuple(x) for x in json.loads(items)]
                texts = {int(n): (int(d), int(bits)) for n, d, bits in (x.split(" ") for x in constant)}
                for n, (k, j) in enumerate(matched_slots(wrapper, skeleton)):
                    rows.append((host, str(digest(skeleton)), n, k, j, *texts.get(n, (None, 0))))
            cols = list(zip(*rows, strict=True)) or [[]] * 7
            kinds = [pa.string(), pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["host", "skeleton", "n", "k", "j", "text", "bits"])

    told = summed.where("kind = 's'").select("host", "what", "constant").join(wrappers.select("host", "items"), "host")
    slots = materialise(told.mapInArrow(run, "host string, skeleton string, n int, k int, j int, text bigint, bits bigint"), "slots")
    each = slots.groupBy("host", "k", "j").agg(F.min("text").alias("lo"), F.max("text").alias("hi"), F.count_if(F.col("text").isNull()).alias("varies"), F.bit_or("bits").alias("bits"))
    kept = each.where((F.col("varies") == 0) & (F.col("lo") == F.col("hi")) & (F.bit_count("bits") >= LEAST_PAGES)).select("host", "k", "j")
    return slots.join(kept, ["host", "k", "j"]).groupBy("host", "skeleton").agg(F.array_sort(F.collect_list("n")).alias("slots"))


def _with(pages: DataFrame, side: DataFrame, on: list[str]) -> DataFrame:
    """Left join that broadcasts a side of string columns of a checked size only."""
    size = side.agg(F.coalesce(F.sum(sum((F.coalesce(F.octet_length(c), F.lit(0)) for c in side.columns), F.lit(32))), F.lit(0))).first()[0]
    return pages.join(F.broadcast(side) if size <= BROADCAST_BYTES else side, on, "left")


def extract_main_text(pages: DataFrame, keep: list[str], url: str = "url", page: str = "html") -> DataFrame:
    """``keep`` columns with text and n_chars (code points) of every page."""
    ship(pages.sparkSession)
    host_, page_, roots_, some_, skeleton_, slots_ = (unused(keep, f"_{x}") for x in ("host", "page", "roots", "some", "skeleton", "slots"))
    summed = outlines_of(pages, url, page)
    wrappers = materialise(infer_wrappers(summed).drop("expression"), "wrappers")
    found = materialise(template_slots(summed, wrappers), "template")
    discard(summed)
    marked = found.select("host").distinct().withColumn(some_, F.lit("y"))
    roots = wrappers.join(marked, "host", "left").select(F.col("host").alias(host_), F.array_join("roots", "\n").alias(roots_), some_)
    template = found.select(F.col("host").alias(host_), F.col("skeleton").alias(skeleton_), F.array_join(F.transform("slots", lambda x: x.cast("string")), " ").alias(slots_))
    slim = pages.select(*keep, F.col(page).alias(page_), host_of(F.col(url)).alias(host_))
    met = _with(slim, roots, [host_]).select(*keep, page_, roots_, host_, some_)
    at = len(keep)

    def skeletons(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [str(digest(slotted(p)[0])) if some else None for p, some in zip(batch.column(at).to_pylist(), batch.column(at + 3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[: at + 3], pa.array(found, pa.string())], names=[*batch.schema.names[: at + 3], skeleton_])

    if template.limit(1).count():
        named = met.mapInArrow(skeletons, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in met.schema.fields[: at + 3]) + f", `{skeleton_}` string")
        met = _with(named, template, [host_, skeleton_]).select(*keep, page_, roots_, slots_)
    else:
        met = met.select(*keep, page_, roots_, F.lit(None).cast("string").alias(slots_))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in met.schema.fields if f.name in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(p, r.split("\n") if r else [], frozenset(map(int, s.split(" "))) if s else frozenset()) for p, r, s in zip(*(batch.column(at + k).to_pylist() for k in range(3)), strict=True)]
            yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(at)], pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=[*keep, "text", "n_chars"])

    return met.mapInArrow(run, f"{kinds}, text string, n_chars bigint")
