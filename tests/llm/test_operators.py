"""Corpus operators against brute force, the libraries and round trips, on small and awkward inputs."""

import hashlib
import random
import zlib
from collections import defaultdict

import numpy as np
from tagsurge import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

TEXTS = [
    (1, "one two three four five six seven eight nine ten " * 12),
    (2, "one two three four five six seven eight nine ten " * 12),
    (3, None),
    (4, ""),
    (5, "   \n\t "),
    (6, "ÄÖÜ straße déjà vu 中文 😀 \x1c odd space <|endoftext|> ▁ bar"),
    (7, "a" * 700),
    (8, "x" * 30000 + " " + "y" * 300),
    (9, "short"),
    (9, "short"),
    (10, "The THE the, the. the! don't can't 12 345 ... "),
]


@pytest.fixture
def docs(spark):
    rows = [(i, t, None, "s", 0, "clash") for i, t in TEXTS]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, runs string")


@pytest.fixture
def nothing(docs):
    return docs.limit(0)


def test_pieces_equal_the_library(spark, docs, nothing):
    import sentencepiece

    from tagsurge.llm.piece_codec import PieceCodec, decode_pieces, encode_pieces, round_trip, round_trip_digests

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    library, own = sentencepiece.SentencePieceProcessor(model_file=path), PieceCodec(path)
    rng = random.Random(3)
    bits = ["a", "b", "the", "ing", " ", "  ", "\n", ".", "é", "ß", "中", "😀", "▁", "<s>", "<0x0A>", "1", "tion", "\x00"]
    texts = [t or "" for _, t in TEXTS] + ["".join(rng.choices(bits, k=rng.randrange(30))) for _ in range(1500)]
    for t in texts:
        ids = library.encode(t)
        assert own.encode(t) == ids
        assert own.decode(ids) == library.decode(ids)
    back = decode_pieces(encode_pieces(docs, path), path).collect()
    at_once = {r.doc_id: (r.ids, r.decoded) for r in round_trip(docs, path).collect()}
    assert at_once == {r.doc_id: (r.ids, r.decoded) for r in back}
    assert all(r.decoded == library.decode(library.encode(r.text or "")) for r in back)
    for r in round_trip_digests(docs, path).collect():
        ids = library.encode(dict(TEXTS)[r.doc_id] or "")
        assert (r.n_tokens, r.ids_sha256) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
    assert round_trip_digests(nothing, path).count() == 0


def test_a_worker_holds_what_one_operator_remembers(nothing):
    import sentencepiece

    from tagsurge.llm import near_dup, piece_codec, suffix_dedup

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    assert all("worker_of" in module.__dict__ for module in (near_dup, suffix_dedup))
    own = piece_codec.codec(path)
    for text in ("plain words, twice plain", "words <s> odd\x00 中😀 ab", "a\x00,b  ▁ c", " lead", "1,2,3"):
        for _ in range(2):
            ids = library.encode(text)
            told = own.digest(text)
            assert told[:2] == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
            assert told[2] == hashlib.sha256(library.decode(ids).encode()).hexdigest()
    assert own.memo and piece_codec.codec(path) is own and own.memo
    near_dup.worker_of("near_dup")
    assert not (own.memo or own.older_memo or own.parts or own.older_parts or own.stays)
    assert own.digest("plain words")[0] == len(library.encode("plain words"))


def test_words_of_any_case_are_remembered_once():
    from tokenizers import Tokenizer

    from tagsurge.llm.id_store import WordEncoder

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library, own = Tokenizer.from_file(path), WordEncoder(path)
    own.encode("Größe GRÖSSE Word word WORD word. Word.")
    assert sorted(own.memo) == sorted(["größe", "grösse", "word", "word.", "."])
    rng = random.Random(4)
    bits = ["a", "B", "The", " ", "\n", ".", "É", "ß", "µ", "ª", "«", "\xa0", "\x85", "×", "中", "Σ", "İ", "<|endoftext|>", "<|ENDOFTEXT|>", "<|End", "oftext|>", "1", "'S", "...", "$$", "\x1d", "Þ"]
    for _ in range(1500):
        text = "".join(rng.choices(bits, k=rng.randrange(1, 14)))
        assert own.encode(text).tolist() == library.encode(text, add_special_tokens=False).ids, repr(text)


def test_id_store_round_trip_and_random_access(spark, docs, nothing, tmp_path):
    from tokenizers import Tokenizer

    from tagsurge.llm.id_store import Block, pack_block, read_documents, read_index, write_store

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    write_store(docs, f"{tmp_path}/ids", path, end_id=2)
    rows = sorted(read_index(spark, f"{tmp_path}/ids").collect(), key=lambda r: r.start)
    at = 0
    for row, (i, t) in zip(rows, sorted(TEXTS, key=lambda x: x[0]), strict=True):
        ids = library.encode(t or "", add_special_tokens=False).ids + [2]
        assert (row.doc_id, row.start, row.n_tokens, row.ids_crc32) == (i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    found = {r.doc_id: r.ids for r in read_documents(spark, f"{tmp_path}/ids", [6, 8]).collect()}
    assert found == {i: library.encode(dict(TEXTS)[i], add_special_tokens=False).ids + [2] for i in (6, 8)}
    write_store(nothing, f"{tmp_path}/none", path, end_id=2)
    assert read_index(spark, f"{tmp_path}/none").count() == 0
    rng = np.random.default_rng(1)
    parts = [np.tile(rng.integers(0, 50, 7), n).astype(np.uint16) for n in (1, 40, 900, 3)] + [np.zeros(5000, np.uint16)]
    block = Block(pack_block(list(range(5)), parts))
    assert block.n_symbols < block.n_ids / 20
    assert np.array_equal(block.all_ids(), np.concatenate(parts))
    assert all(np.array_equal(block.document(k), p) for k, p in enumerate(parts))


def test_grammar_ends_when_no_pair_repays_its_rule():
    from tagsurge.llm.id_store import LEAST_PLACES, Block, compress_ids, pack_block

    rng = np.random.default_rng(14)
    periodic = np.tile(np.arange(300, dtype=np.uint16), 2000)
    terminals, rules, left = compress_ids(periodic)
    assert len(left) + 2 * len(rules) < len(periodic) / 100
    zipf = np.minimum(rng.zipf(1.3, 300_000), 40_000).astype(np.uint16)
    for ids in (zipf, np.zeros(1001, np.uint16), rng.integers(0, 2, 5000).astype(np.uint16), np.empty(0, np.uint16), np.array([7], np.uint16)):
        terminals, rules, left = compress_ids(ids)
        places, before = defaultdict(int), defaultdict(lambda: -2)
        for k, pair in enumerate(zip(left[:-1].tolist(), left[1:].tolist(), strict=True)):
            if before[pair] != k - 1 or pair[0] != pair[1]:
                places[pair] += 1
                before[pair] = k
        assert max(places.values(), default=0) < LEAST_PLACES
        cuts = np.sort(rng.integers(0, len(ids) + 1, 40))
        parts = np.split(ids, cuts)
        block = Block(pack_block(list(range(41)), parts))
        assert np.array_equal(block.all_ids(), ids)
        assert all(np.array_equal(block.document(k), p) for k, p in enumerate(parts))
    whole = Block(pack_block(list(range(41)), np.split(zipf, np.arange(1, 41) * 7000)))
    whole.document(3)
    assert whole.inflated <= 2 < len(whole.chunk_ends)


def test_words_are_encoded_as_texts_are(tmp_path):
    import json

    import pyarrow.parquet as pq
    from tokenizers import Tokenizer

    from tagsurge.llm.id_store import WordEncoder

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library, own = Tokenizer.from_file(path), WordEncoder(path)
    texts = pq.read_table("/root/testdata/sf0.001/documents.parquet").column("text").to_pylist()
    texts += ["<|ENDOFTEXT|> <|endoftext|>. x<|startoftext|>y", "It's DON'T we'LL 'Tis rock'n'roll", "ÀÉ. straße! ẞ İ ﬁ K e\u0301 \u00a0x\u2003y\u200bz", "a\x85b\x1fc d\x0be", "İstanbul, NAÏVE; x2y 3.14 100% C++ #tag @you"]
    assert own.wordwise
    for t in texts:
        assert own.encode(t).tolist() == (library.encode(t, add_special_tokens=False).ids if t else [])
    cased = json.load(open(path))
    cased["normalizer"] = None
    (tmp_path / "cased.json").write_text(json.dumps(cased))
    other, whole = WordEncoder(str(tmp_path / "cased.json")), Tokenizer.from_file(str(tmp_path / "cased.json"))
    assert not other.wordwise and all(other.encode(t).tolist() == whole.encode(t, add_special_tokens=False).ids for t in texts[-5:])


def test_language_model_held_out_and_edges(spark, nothing):
    from tagsurge.llm.language_id import LanguageConfig, fit_languages, predict_languages

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = fit_languages(docs.where("doc_id % 4 <> 2"), config=LanguageConfig(per_language=60, epochs=3))
    held = predict_languages(docs.where("doc_id % 4 = 2"), model, ["doc_id", "lang"]).collect()
    assert np.mean([r.lang == r.lang_pred for r in held]) > 0.95
    odd = spark.createDataFrame([(1, None), (2, "123 !!"), (3, "")], "doc_id bigint, text string")
    assert {r.lang_pred for r in predict_languages(odd, model, ["doc_id"]).collect()} == {"und"}
    untrained = fit_languages(nothing)
    assert [r.lang_pred for r in predict_languages(odd, untrained, ["doc_id"]).collect()] == ["und"] * 3


def test_main_text_and_wrappers(spark):
    from tagsurge.llm.wrapper_extract import align, content_roots, expression, extract_main_text, fold, infer, infer_wrappers, main_text, outline, outlines_of

    assert fold("ul li # /li li # /li /ul".split()) == ["ul", "(li # /li)+", "/ul"]
    a, b = "body div # /div p # /p /body", "body div # /div p # /p p # /p aside # /aside /body"
    wrapper = infer([" ".join(fold(x.split())) for x in (a, b)])
    assert expression(wrapper) == "body div # /div (p # /p)+? (aside # /aside)? /body" or "aside" in expression(wrapper)
    assert align([("p", False, False)], []) == [("p", False, True)]
    page = '<html><body><nav><a href=x>m</a></nav><div class="sidebar">s</div><article><h1>T &amp;  U</h1><p>one<br>two<p>three <b>x</b>&nbsp;y<script>p("</p>")</script></article><div id="comments">c</div><form>f</form><footer>z</footer>'
    _, mass = outline(page)
    assert content_roots(infer([outline(page)[0]]), mass) == ["html/body/article"]
    assert main_text(page, ["html/body/article"]) == "T & U\none two\nthree x y"
    rows = [(1, "http://h/1", page), (2, "http://h/2", None), (3, None, ""), (4, "http://g/", "plain text only"), (4, "http://g/", "plain text only")]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    found = {r.page_id: (r.text, r.n_chars) for r in extract_main_text(pages, ["page_id", "url"]).collect()}
    assert found == {1: ("T & U\none two\nthree x y", 23), 2: ("", 0), 3: ("", 0), 4: ("plain text only", 15)}
    assert infer_wrappers(outlines_of(pages.limit(0))).count() == 0
    clash = pages.withColumnsRenamed({"page_id": "_page"}).withColumn("_HOST", F.lit("mine"))
    assert {(r["_page"], r["_HOST"], r.n_chars) for r in extract_main_text(clash, ["_page", "_HOST"]).collect()} == {(k, "mine", n) for k, (_, n) in found.items()}


def test_wrapper_slots_decide_what_is_template(spark):
    from tagsurge.llm.wrapper_extract import extract_main_text, infer, infer_wrappers, match, matched_slots, outlines_of, slotted, template_slots

    wrapper = [("a", False, True), ("b", False, False), ("a", False, False), ("c", False, True)]
    assert match(wrapper, [("b", False, False), ("a", True, False)]) == [1, 2]
    assert match(wrapper, [("a", False, False), ("b", False, False), ("a", False, False)]) == [0, 1, 2]
    assert match(wrapper, [("a", False, False), ("b", False, False)]) is None
    html = '<body><div class="top">Call <b>us</b></div><div class="one"><p>{0} lead</div><div class="two"><p>{0} long rest of the page {0}<p>{0} and more of it{1}</div><div class="end">Call us</div>'
    pages = [("http://h/%d" % k, html.format(k, "<p>extra" if k % 2 else "")) for k in range(6)]
    pages += [("http://few/%d" % k, html.format(k, "")) for k in range(2)] + [("http://copies/", html.format(1, ""))] * 4
    skeletons = sorted({slotted(p)[0] for _, p in pages[:6]})
    own = infer(skeletons[:1])
    slots = matched_slots(own, skeletons[0])
    assert len(slots) == len(set(slots)) == skeletons[0].count("#") and matched_slots([("p", False, False)], skeletons[0]) == []
    table = spark.createDataFrame([(n, *p) for n, p in enumerate(pages)], "page_id bigint, url string, html string")
    found = {r.page_id: r.text for r in extract_main_text(table, ["page_id"]).collect()}
    for n, (url, _) in enumerate(pages):
        k = 1 if "copies" in url else int(url[-1])
        own = f"{k} lead\n{k} long rest of the page {k}\n{k} and more of it" + ("\nextra" if "/h/" in url and k % 2 else "")
        assert found[n] == (own if "/h/" in url else f"Call us\n{own}\nCall us")


def test_wrappers_aligned_in_parts_and_wrong_ones(spark, monkeypatch):
    from tagsurge.llm import wrapper_extract as w

    html = "<body><div>Call us today</div>" + "{0}<p>page {1} says {1}</p><div>All rights kept</div></body>"
    pages = [(n, "http://h/", html.format(f"<h2>part {n}</h2>" * (n % 2) + f"<pre>x{n}</pre>" * (n % 3 == 0) + "<hr><ul><li>a {0}</ul>".format(n) * (n % 5 == 0), n)) for n in range(40)]
    table = spark.createDataFrame(pages, "page_id bigint, url string, html string")
    read = lambda: {r.page_id: r.text for r in w.extract_main_text(table, ["page_id"]).collect()}
    whole = read()
    assert all("Call us" not in t and "All rights" not in t and f"page {n} says {n}" in t for n, t in whole.items())
    monkeypatch.setattr(w, "SKELETONS_A_TASK", 3)
    summed = w.outlines_of(table)
    assert summed.where("kind = 's'").count() > 6 and w.infer_wrappers(summed).count() == 1
    assert read() == whole
    # What a wrapper that fits no page leaves: nothing is known to be the template's.
    monkeypatch.setattr(w, "infer_wrappers", lambda s: s.sparkSession.createDataFrame([("h", 40, '[["b", false, false]]', "b", [])], "host string, pages bigint, items string, expression string, roots array<string>"))
    assert all("Call us" in t for t in read().values())


def test_long_pages_and_repeated_rows(spark):
    from tagsurge.llm.wrapper_extract import extract_main_text

    long = "<body><article>" + "".join(f"<p>line {k} of many</p>" for k in range(20_000)) + "</article></body>"
    table = spark.createDataFrame([(1, "http://h/1", long), (1, "http://h/1", long), (2, "http://h/2", "<article><p>short")], "page_id bigint, url string, html string")
    found = sorted((r.page_id, r.text.count("\n"), r.n_chars) for r in extract_main_text(table, ["page_id"]).collect())
    text = "\n".join(f"line {k} of many" for k in range(20_000))
    assert found == [(1, 19_999, len(text))] * 2 + [(2, 0, 5)]


def removed_by_force(texts, length):
    data = [(t or "").encode() for t in texts]
    seen = defaultdict(int)
    for d in data:
        for k in range(len(d) - length + 1):
            seen[d[k : k + length]] += 1
    out = []
    for d in data:
        cover = np.zeros(len(d), bool)
        for k in range(len(d) - length + 1):
            if seen[d[k : k + length]] > 1:
                cover[k : k + length] = True
        out.append(cover)
    return data, out


def test_repeated_spans_against_force(spark, docs):
    from tagsurge.llm.suffix_dedup import removal_digests, without_repeats

    rng = random.Random(5)
    passage = "".join(rng.choices("abcdefgh ", k=450))
    rows = list(TEXTS)
    for i in range(20, 60):
        own = "".join(rng.choices("abcdefgh é", k=rng.randrange(900)))
        cut = passage[rng.randrange(150) :][: rng.randrange(150, 450)]
        at = rng.randrange(len(own) + 1)
        rows.append((i, own[:at] + cut + own[at:]))
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    data, cover = removed_by_force([t for _, t in rows], 200)
    want = sorted((i, len(d), int(c.sum()), hashlib.sha256(np.frombuffer(d, np.uint8)[~c].tobytes()).hexdigest()) for (i, _), d, c in zip(rows, data, cover, strict=True))
    got = sorted((r.doc_id, r.n_bytes, r.n_removed, r.kept_sha256) for r in removal_digests(table, 200).collect())
    assert got == want
    kept = without_repeats(docs, 200)
    assert kept.columns == docs.columns and kept.count() == len(TEXTS)
    clash = docs.withColumns({"_repeat_doc": F.lit("mine"), "_REPEAT_runs": F.lit(7)})
    assert {(r["_repeat_doc"], r["_REPEAT_runs"]) for r in without_repeats(clash, 200).collect()} == {("mine", 7)}
    assert without_repeats(docs.limit(0), 200).count() == 0
    with pytest.raises(ValueError):
        removal_digests(table, 8)


@pytest.mark.parametrize("length", [16, 40, 1500])
def test_repeated_spans_of_other_lengths(spark, length):
    from tagsurge.llm.suffix_dedup import removal_digests

    rng = random.Random(length)
    passage = "".join(rng.choices("abcdefgh", k=4 * length))
    rows = []
    for i in range(24):
        own = "".join(rng.choices("ijklmnop\x00", k=rng.randrange(3 * length)))
        cut = passage[rng.randrange(2 * length) :][: rng.randrange(length // 2, 2 * length)]
        rows.append((i, own + cut + own[: length - 1]))
    data, cover = removed_by_force([t for _, t in rows], length)
    got = {r.doc_id: r.n_removed for r in removal_digests(spark.createDataFrame(rows, "doc_id bigint, text string"), length).collect()}
    assert got == {i: int(c.sum()) for (i, _), c in zip(rows, cover, strict=True)}


@pytest.mark.parametrize("hot", [4, 40])
def test_hot_anchors_are_parted_without_loss(spark, monkeypatch, hot):
    from tagsurge.llm import suffix_dedup

    monkeypatch.setattr(suffix_dedup, "HOT_REGIONS", hot)
    monkeypatch.setattr(suffix_dedup, "BATCH_WINDOWS", 300)
    rng = random.Random(hot)
    line, passage = ("".join(rng.choices("abcdefgh", k=n)) for n in (90, 260))
    rows = []
    for i in range(120):
        around = ["".join(rng.choices("ijkl", k=150)) for _ in range(2)]
        middle = passage if i % 3 == 0 else passage[:100] + "X" + passage[100:] if i % 3 == 1 else line
        rows.append((i, around[0] + middle + (around[1] if i % 4 else "same end of some " * 12)))
    data, cover = removed_by_force([t for _, t in rows], 200)
    got = {r.doc_id: r.n_removed for r in suffix_dedup.removal_digests(spark.createDataFrame(rows, "doc_id bigint, text string"), 200).collect()}
    assert got == {i: int(c.sum()) for (i, _), c in zip(rows, cover, strict=True)}


def test_suffix_family_levels(spark):
    from tagsurge.llm.suffix_dedup import SuffixFamily

    rng = np.random.default_rng(2)
    text = rng.integers(97, 100, 605).astype(np.uint8)
    family, hit = SuffixFamily(6), set()
    for k in range(0, 600, 50):
        hit |= set(family.add(text[k : k + 55], np.arange(50), np.arange(k, k + 50)).tolist())
        for level, places, _ in family.levels:
            heads = [level[p : p + 6].tobytes() for p in places]
            assert heads == sorted(heads)
    sizes = [len(x[1]) for x in family.levels]
    assert sum(sizes) == 600 and len(sizes) < 12
    seen = defaultdict(list)
    for k in range(600):
        seen[text[k : k + 6].tobytes()].append(k)
    assert hit == {k for v in seen.values() if len(v) > 1 for k in v}


def linked_by_force(rows, words, percent):
    import re

    sets = []
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        sets.append((i, {tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else {tuple(w)} if w else set()))
    parent = {i: i for i, _ in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and 100 * len(a & b) >= percent * len(a | b):
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i, _ in sets}


def test_near_duplicates_against_force(spark, docs):
    from tagsurge.llm.near_dup import near_duplicates, one_of_each

    rng = random.Random(9)
    vocabulary = [f"w{k}" for k in range(4000)]
    common = rng.choices(vocabulary, k=120)
    rows = [(i, t) for i, t in dict(TEXTS).items()]
    for g in range(12):
        base = rng.choices(vocabulary, k=60) + (common if g % 2 else [])
        for c in range(6):
            copy = list(base)
            for _ in range(rng.randrange(4)):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            rows.append((100 + 10 * g + c, " ".join(copy)))
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = linked_by_force(rows, 4, 80)
    got = {r.doc_id: r.component_id for r in near_duplicates(table, 4, 80).collect()}
    assert got == want
    assert one_of_each(docs).columns == docs.columns
    assert sorted(r.doc_id for r in one_of_each(docs).collect()) == [1, 3, 4, 5, 6, 7, 8, 9, 10]


@pytest.mark.parametrize("percent", [70, 90, 100])
def test_near_duplicates_at_other_similarities(spark, percent):
    from tagsurge.llm.near_dup import most_apart, near_duplicates

    rng = random.Random(percent)
    rows = []
    for g in range(10):
        base = [f"w{rng.randrange(10**6)}" for _ in range(80)]
        for c in range(5):
            copy = list(base)
            for _ in range(rng.randrange(7) if c else 0):
                copy[rng.randrange(len(copy))] = f"x{rng.randrange(10**6)}"
            rows.append((10 * g + c, " ".join(copy)))
    got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), 3, percent).collect()}
    assert got == linked_by_force(rows, 3, percent)
    assert most_apart(32, 70) > most_apart(32, 80) > most_apart(32, 95) and most_apart(32, 100) == 0
    with pytest.raises(ValueError):
        near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), 3, 50)


def test_near_duplicates_with_null_ids(spark, nothing):
    from tagsurge.llm.near_dup import near_duplicates, one_of_each

    t = " ".join(f"w{k}" for k in range(60))
    rows = [(None, t), (1, t), (2, t), (3, t + " x"), (None, None), (None, "other words here")]
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    found = [(r.doc_id, r.component_id, r.kept) for r in near_duplicates(table, 4, 80).collect()]
    assert sorted(found, key=str) == sorted([(1, 1, True), (2, 1, False), (3, 1, False), (None, None, True), (None, None, True), (None, None, True)], key=str)
    assert [r.doc_id for r in one_of_each(table, 4, 80).where("doc_id is not null").collect()] == [1]
    assert near_duplicates(nothing).count() == 0 == one_of_each(nothing).count()


def test_near_duplicates_with_repeated_ids(spark):
    from tagsurge.llm.near_dup import near_duplicates, one_of_each

    rng = random.Random(13)
    texts = [[f"{c}{rng.randrange(10**6)}" for _ in range(60)] for c in "abcd"]
    near = [t[:-1] + ["edit"] for t in texts]
    rows = [(5, texts[0]), (5, texts[1]), (5, texts[2]), (5, near[2]), (7, near[0]), (8, near[1]), (9, texts[3]), (9, texts[3]), (9, near[3])]
    for order in (rows, rows[::-1]):
        table = spark.createDataFrame([(i, " ".join(t)) for i, t in order], "doc_id bigint, text string").repartition(3)
        left = [(r.doc_id, r.text[0]) for r in one_of_each(table, 4, 80).collect()]
        # One row of each family, whatever ids its rows repeat.
        assert sorted(x for _, x in left) == ["a", "b", "c", "d"]
        found = near_duplicates(table, 4, 80).collect()
        assert len(found) == len(rows) and {r.component_id for r in found} <= {5, 7, 8, 9}


def test_leaks_found_and_clean_documents_left(spark):
    from tagsurge.llm.decontaminate import edits_within, leaked_items, without_leaks

    rng = random.Random(4)
    vocabulary = [f"v{k}" for k in range(500)]
    items = [(i, " ".join(rng.choices(vocabulary, k=30))) for i in range(6)] + [(50, None), (51, "too short")]
    rows = [(100 + k, " ".join(rng.choices(vocabulary, k=200))) for k in range(20)] + [(1, None), (2, "")]
    for i in range(6):
        w = items[i][1].split()
        w[4], w[17] = "EDIT", "EDIT"
        del w[22]
        rows.append((i + 10, " ".join(rng.choices(vocabulary, k=50) + w + rng.choices(vocabulary, k=50))))
    docs = spark.createDataFrame([(*r, "c") for r in rows], "doc_id bigint, text string, edits string")
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    found = {(r.doc_id, r.item_id): r.edits for r in leaked_items(docs, bench).collect()}
    assert found == {(i + 10, i): 3 for i in range(6)}
    assert {r.doc_id for r in without_leaks(docs, bench).collect()} == {r[0] for r in rows if not 10 <= r[0] < 16}
    assert edits_within(np.array([1, 2, 3], np.uint64), np.array([9, 1, 3, 9], np.uint64))[0] == 1


def test_leaks_of_every_length_at_the_edit_limit():
    from tagsurge.llm.decontaminate import ItemIndex, edits_within
    from tagsurge.llm.near_dup import word_hashes

    rng = random.Random(12)
    items = [" ".join(f"i{n}x{k}" for k in range(n)) for n in range(1, 62)] + [" ".join(f"long{n}x{k}" for k in range(n)) for n in (90, 170)]
    hashed = [word_hashes(t) for t in items]
    index = ItemIndex(list(range(len(items))), hashed, 0.2, 6, 0.9999)
    w = items[14].split()
    w[3] = w[8] = w[12] = "EDIT"
    copies = [(14, w)]
    for k, text in enumerate(items):
        for c in range(12):
            w, limit = text.split(), len(text.split()) // 5
            for e in range(limit + (c == 11)):
                kind = 0 if c < 6 else rng.randrange(3)
                at = (2 * e + 1) * len(w) // (2 * limit) if c == 0 else rng.randrange(len(w))
                w[at : at + (kind != 1)] = [] if kind == 2 else [f"edit{e}"]
            copies.append((k, w))
    for k, w in copies:
        text = " ".join([f"a{x}" for x in range(rng.randrange(40))] + w + [f"z{x}" for x in range(rng.randrange(40))])
        edits = edits_within(hashed[k], word_hashes(text))[0]
        found = {i: e for i, e, _, _ in index.leaks(text)}
        assert found == ({k: edits} if edits <= len(hashed[k]) // 5 else {})


def test_buckets_bring_items_forward_and_recall_holds():
    from tagsurge.llm.decontaminate import ItemIndex, edits_within
    from tagsurge.llm.near_dup import word_hashes

    rng = random.Random(31)
    vocabulary = [f"v{k}" for k in range(3000)]
    items = [rng.choices(vocabulary, k=n) for n in (8, 10, 11, 15, 25, 50, 100) for _ in range(4)]
    hashed = [word_hashes(" ".join(w)) for w in items]
    index = ItemIndex(list(range(len(items))), hashed, 0.2, 6, 0.9999)
    texts, want = [], []
    for k, item in enumerate(items):
        for kinds in ((0,), (1, 2), (0, 1, 2)):
            for _ in range(8):
                w, limit = list(item), len(item) // 5
                for _ in range(limit):
                    kind, at = rng.choice(kinds), rng.randrange(len(w))
                    w[at : at + (kind != 1)] = [] if kind == 2 else [f"edit{rng.randrange(10**6)}"]
                text = " ".join(rng.choices(vocabulary, k=30) + w + rng.choices(vocabulary, k=30))
                texts.append(text)
                want.append({i for i, h in enumerate(hashed) if edits_within(h, word_hashes(text))[0] <= len(h) // 5})
                assert k in want[-1]
    assert [{i for i, *_ in index.leaks(t)} for t in texts] == want
    # With buckets that hold nothing alike no candidate comes forward.
    for n in index.of_length:
        hashes, order = index._tables(n)
        index.buckets[n] = (np.zeros_like(hashes), order)
    assert not any(index.leaks(t) for t in texts)


def test_toxicity_orders_severity(spark, docs, nothing):
    from tagsurge.llm.toxicity import fit_ordinal, fit_toxicity, graded, without_toxic

    rng = random.Random(8)
    plain = [f"word{k}" for k in range(60)]
    texts, toxic = [], []
    letters = str.maketrans("0123456789", "abcdefghij")
    for k in range(500):
        bad = k % 5 == 0
        w = rng.choices(plain, k=20) + (rng.sample(["idiot", "trash", "moron"], 1 + k % 2) if bad else [])
        texts.append(" ".join(w).translate(letters))
        toxic.append(int(bad))
    model = fit_ordinal(texts, graded(texts, toxic))
    z = np.array([model.score(t) for t in ("word", "you idiot", "idiot trash moron")])
    severity = model.expected(z)
    assert severity[0] < severity[1] < severity[2] and severity[0] < model.bound <= severity[1]
    assert np.all(np.diff(model.cuts) >= 0)
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    free = fit_toxicity(docs, labels)
    assert without_toxic(docs, free).count() == len(TEXTS) and without_toxic(nothing, free).count() == 0


def test_toxicity_bound_holds_for_the_whole_table(spark):
    from tagsurge.llm.toxicity import ToxicityConfig, fit_toxicity, score_toxicity

    rng = random.Random(21)
    plain = ["word" + chr(97 + k) for k in range(6)]
    rows = []
    for k in range(8800):
        bad = k % 11 == 0
        extra = ["grim"] + (["vile"] if k % 2 else []) if bad else ["grim"] if rng.random() < 0.02 else []
        rows.append((k, " ".join(plain + extra), int(bad)))
    table = spark.createDataFrame(rows, "doc_id bigint, text string, toxic int")
    model = fit_toxicity(table.select("doc_id", "text"), table.select("doc_id", "toxic"), ToxicityConfig(sample=800))
    truth = {i: bad for i, _, bad in rows}
    flagged = [truth[r.doc_id] for r in score_toxicity(table.select("doc_id", "text"), model).collect() if r.toxic]
    assert len(flagged) > 300 and np.mean(flagged) >= 0.97


def test_top_k_against_products(spark):
    from tagsurge.llm.topk import Lists, top_k

    rng = np.random.default_rng(6)
    rows = [(i, rng.normal(size=8).astype(float).tolist()) for i in range(120)] + [(500, None), (600, [float("nan")] * 8), (700, [None] * 8), (800, [1.0, 2.0]), (5, rng.normal(size=8).tolist()), (900, [])]
    table = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    got = defaultdict(list)
    for r in top_k(table, table.where("vec_id % 30 = 0"), 4).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.score, r.vec_id))
    live = [(i, np.floor(1024 * np.array(v, np.float32).astype(float)).astype(int)) for i, v in rows[:121] + [rows[124]] if v and len(v) == 8 and None not in v and not np.isnan(v).any()]
    for q in (0, 30, 60, 90):
        vector = dict(live)[q]
        want = sorted(((int(vector @ v), i) for i, v in live if i != q), key=lambda x: (-x[0], x[1]))[:4]
        assert got[q] == want
    twice = spark.createDataFrame([(30, [1.0] * 8), (30, [-1.0] * 8), (30, [1.0] * 8)], "vec_id bigint, embedding array<float>")
    apart = sorted((r["rank"], r.vec_id) for r in top_k(table, twice, 2).collect())
    best = [sorted(((int(v @ np.full(8, s * 1024)), i) for i, v in live if i != 30), key=lambda x: (-x[0], x[1]))[:2] for s in (1, -1)]
    assert apart == sorted((n, i) for b in best for n, (_, i) in enumerate(b, 1))
    assert top_k(table.limit(0), table, 3).count() == 0 == top_k(table, table.limit(0), 3).count()
    with pytest.raises(Exception, match="64-bit"):
        top_k(spark.createDataFrame([(1, [1e17, 1.0]), (100, [2.0, 1.0])], "vec_id bigint, embedding array<double>"), twice.select("vec_id", F.array(F.lit(1e17), F.lit(1e17)).alias("embedding")), 3).collect()


def test_top_k_sends_each_block_once_to_a_cell(spark, monkeypatch):
    from tagsurge.llm import topk

    rng = np.random.default_rng(26)
    vectors = np.floor(1024 * rng.normal(size=(400, 6))).astype(int)
    table = spark.createDataFrame([(i, (v / 1024).tolist()) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>")
    for name, value in (("BLOCK_ROWS", 16), ("QUERY_ROWS", 4), ("CELL_QUERIES", 8), ("CELL_BLOCKS", 2)):
        monkeypatch.setattr(topk, name, value)
    found = topk.top_k(table, table.where("vec_id % 10 = 0"), 5)
    # A join holds a block once for each of its query blocks at a time.
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    want = [(q, n, i, s) for q in range(0, 400, 10) for n, (s, i) in enumerate(sorted(((-int(vectors[q] @ v), i) for i, v in enumerate(vectors) if i != q))[:5], 1)]
    assert sorted((r.query_id, r["rank"], r.vec_id, -r.score) for r in found.collect()) == want


def test_bounds_end_the_reading_of_lists():
    from tagsurge.llm.topk import Lists

    rng = np.random.default_rng(16)
    x = rng.normal(size=(4000, 64))
    x = np.floor(1024 * x / np.linalg.norm(x, axis=1)[:, None]).astype(np.int64)
    x[100:160] = x[7]
    skewed = np.floor(x * np.exp(-np.arange(64) / 4)).astype(np.int64)
    for matrix, deepest in ((x, 0.8), (skewed, 0.5)):
        block = Lists(np.arange(4000), matrix)
        for at in (0, 20, 40):
            names = np.arange(at, at + 20)
            for name, (rows, score, depth) in zip(names, block.best(names, matrix[names], 10), strict=True):
                whole = matrix @ matrix[name]
                want = sorted((-int(s), i) for i, s in enumerate(whole) if i != name)[:10]
                assert [(-int(s), int(r)) for r, s in zip(rows, score, strict=True)] == want
                assert depth <= deepest * 4000
        lower, upper = block.bounds(matrix[:5].astype(float), 900)
        product = matrix[:5] @ matrix.T
        assert (lower <= product).all() and (product <= upper).all()


def test_length_tables(spark, docs, nothing):
    from tagsurge.llm.common import materialise
    from tagsurge.llm.token_lengths import at_limit, context_limits, encoded_lengths, length_histogram, quantile

    lengths = encoded_lengths(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    n = sorted(r.n_tokens for r in lengths.collect())
    limits = materialise(context_limits(materialise(length_histogram(lengths), "h")), "limits")
    for r in limits.collect():
        assert r.n_docs == n.count(r.n_tokens) and r.docs_longer == sum(x > r.n_tokens for x in n)
        assert r.truncated_total == sum(min(x, r.n_tokens) for x in n) and r.all_ids == sum(n)
    for limit in (0, 3, 50, 10**6):
        row = at_limit(limits, limit).first()
        assert row.truncated_total == sum(min(x, limit) for x in n)
    assert quantile(limits, 0.5).first().n_tokens == n[(len(n) + 1) // 2 - 1]
    empty = encoded_lengths(nothing, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    assert context_limits(length_histogram(empty)).count() == 0


def test_components_of_long_chains(spark):
    from tagsurge.llm.common import connected_components

    edges = [(k, k + 1) for k in range(40)] + [(100, 101), (103, 101)]
    found = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "src bigint, dst bigint")).collect()}
    assert found == {**{k: 0 for k in range(41)}, 100: 100, 101: 100, 103: 100}


def test_pipeline_on_awkward_rows(spark, docs, tmp_path):
    import corpus_pipeline as p

    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, "one two three four five six seven eight nine")], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    for _, stage in p.STAGES[:-1]:
        assert stage(spark, docs, str(tmp_path)).columns == docs.columns
    rows = p.run(spark, str(tmp_path)).collect()
    assert {3, 4, 5, 6, 9, 10} <= {r.doc_id for r in rows}
    assert all(r.n_tokens == len(r.ids) for r in rows)
