"""Decontamination, BPE, language ID, quality, toxicity and page extraction: brute force, edge cases, held-out accuracy."""

import hashlib
import random
import math
import re
import zlib

import numpy as np
import pytest

from tufilter.llm import bpe, decontaminate, html_extract, langid, quality, toxicity
from tufilter.llm.queries import tokenizer_path

SF = "/root/testdata/sf0.01"


# --- decontamination ---


def slow_words(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def slow_report(docs, items, window=10):
    out = []
    for doc_id, text in docs:
        w = slow_words(text)
        hit, found = set(), set()
        for item_id, item in items:
            v = slow_words(item)
            k = min(window, len(v))
            for i in range(len(v) - k + 1) if v else []:
                for j in range(len(w) - k + 1):
                    if w[j : j + k] == v[i : i + k]:
                        hit.update(range(j, j + k))
                        found.add(item_id)
        ids = sorted(str(i) for i in found if i is not None)
        out.append((doc_id, len(w), len(hit), len(ids), hashlib.sha256(",".join(ids).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def make_cases(seed=3):
    rng = random.Random(seed)
    word = lambda: rng.choice(["the", "of", "a1", "Ünï", "été", "cat", "DOG", "x", "zug", "9"])
    items = [(i, " ".join(word() for _ in range(rng.choice([3, 9, 10, 11, 25])))) for i in range(14)] + [(50, None), (51, ""), (52, "--- !!"), (53, "cat"), (7, "again the same id here"), (None, "item without an id of ten words long enough for one")]
    docs = [(i, " ".join(word() for _ in range(rng.randint(0, 60)))) for i in range(40)]
    docs += [(100 + i, "Before, " + (items[i % 14][1] or "") + "; after " + (items[(i + 3) % 14][1] or "")) for i in range(20)]
    docs += [(200, None), (201, ""), (202, "..."), (203, "item without an id of ten words long enough for one"), (203, "item without an id of ten words long enough for one"), (None, items[0][1]), (204, "the " * 3000)]
    return docs, items


@pytest.mark.parametrize("block_chars", [4_000_000, 120])
def test_decontamination_equals_brute_force(spark, monkeypatch, block_chars):
    docs, items = make_cases()
    df = spark.createDataFrame([(d, t, 1) for d, t in docs], "doc_id bigint, text string, n_hit int")
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    real = decontaminate.find_overlaps
    monkeypatch.setattr(decontaminate, "find_overlaps", lambda d, b, w=10: real(d, b, w, block_chars))
    got = decontaminate.contamination_report(df, bench).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert sorted((tuple(r) for r in got.collect()), key=str) == slow_report(docs, items)
    kept = decontaminate.remove_contaminated(df, bench)
    assert kept.columns == df.columns
    assert kept.count() == sum(not r[-1] for r in slow_report(docs, items))


def test_decontamination_survives_equal_hashes(monkeypatch):
    monkeypatch.setattr(decontaminate, "word_hashes", lambda low, s, e: (np.asarray(e) - np.asarray(s)).astype(np.uint64))
    block = decontaminate.build_block([("1", "aa bb cc")], 3)
    block.hashes, block.numbers = np.array([2], dtype=np.uint64), np.array([1], dtype=np.int32)
    n, text, start, window = decontaminate.search_shard([b"dd ee ff aa", b"aa bb cc"], decontaminate.ShardSearch(block))
    assert n.tolist() == [4, 3] and not len(text)


def test_decontamination_of_empty_tables(spark):
    none = spark.createDataFrame([], "item_id bigint, text string")
    docs = spark.createDataFrame([(1, "a b c")], "doc_id bigint, text string")
    assert decontaminate.contamination_report(docs, none).first().contaminated is False
    assert decontaminate.contamination_report(docs.limit(0), none).count() == 0


# --- BPE ---


@pytest.fixture(scope="module")
def word_bpe():
    return bpe.load_word_bpe(tokenizer_path())


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path())


def odd_texts():
    rng = random.Random(8)
    ranges = [(32, 127), (0x80, 0x250), (0x370, 0x500), (0x3000, 0x3100), (0x1F300, 0x1F600), (0, 33)]
    fixed = [
        "", "Hello World's it’s 12,34!! <|endoftext|>x<|startoftext|>", "ΑΣ ΟΔΟΣ İstanbul \x1c\x1f a\x85b\xa0c", "日本語 é é ß ǅ ​﻿", "'stupid don't I'LL", "½ ² Ⅷ ٣",
        "<|endoftext|", " <|ENDOFTEXT|> ", "x" * 5000, "ab" * 40 + "é" * 60, "\x00\x01\x7f😀👍🏽" * 3, "ﬁ ſ K Å ẞ", "word " * 500,
    ]
    return fixed + ["".join(chr(rng.randrange(*rng.choice(ranges))) for _ in range(60)) for _ in range(150)]


def test_encoding_equals_the_library(word_bpe, library):
    texts = odd_texts()
    split = bpe.Splitter(word_bpe)
    lexicon = bpe.build_lexicon(word_bpe, [w for t in texts[::2] for w in split.plain(t)])
    encoder = bpe.Encoder(word_bpe, lexicon, keep_words=50)
    got = [ids for i in range(0, len(texts), 20) for ids in encoder.encode(texts[i : i + 20])]
    assert got == [library.encode(t, add_special_tokens=False).ids for t in texts]
    assert bpe.Encoder(word_bpe, bpe.build_lexicon(word_bpe, [])).encode(texts) == got  # the lexicon changes nothing
    merger = bpe.Merger(word_bpe)
    words = [w.encode() for t in texts for w in split.plain(t)][:800]
    assert merger.encode(words) == [merger.encode_long(w) for w in words]


def test_transducer_is_minimal_and_exact():
    words = {w.encode(): [n, n + 1] for n, w in enumerate(sorted({a + b for a in ("", "re", "un", "x") for b in ("do", "doing", "done", "play", "playing", "é")}))}
    fst = bpe.build_transducer(words)
    lexicon = bpe.MappedLexicon(fst)
    keys = list(words)
    index = lexicon.find([*keys, b"", b"d", b"doi", b"doingx", b"zzz"])
    assert (index[: len(keys)] >= 0).all() and (index[len(keys) :] < 0).all()
    assert sorted(index[: len(keys)].tolist()) == list(range(len(keys)))
    flat, count = lexicon.ids(index[: len(keys)])
    assert flat.reshape(-1, 2).tolist() == [words[k] for k in keys] and set(count.tolist()) == {2}
    # no two states with the same future
    rows = {}
    for s in range(len(fst.final)):
        at = fst.state == s
        rows[s] = (bool(fst.final[s]), tuple(zip(fst.byte[at].tolist(), fst.target[at].tolist())))
    assert len(set(rows.values())) == len(rows)


def test_encode_and_decode_columns(spark, word_bpe, library):
    texts = [None, *odd_texts()[:20], "twice", "twice"]
    df = spark.createDataFrame([(i, t, 5) for i, t in enumerate(texts)], "doc_id bigint, text string, ids int")
    words = bpe.frequent_words(df, word_bpe)
    assert "word" in words and "word" in bpe.frequent_words(df.repartition(3), word_bpe)
    out = bpe.decode(bpe.encode(df, word_bpe, bpe.build_lexicon(word_bpe, words)), word_bpe)
    for r in out.collect():
        want = library.encode(r.text or "", add_special_tokens=False).ids
        assert r.ids == want and r.decoded == library.decode(want, skip_special_tokens=False)
    odd = spark.createDataFrame([(1, None), (2, [3306, None, -5, 10**6])], "i int, ids array<int>")
    assert [r.decoded for r in bpe.decode(odd, word_bpe).orderBy("i").collect()] == ["", "hello</w>"]
    assert bpe.encode(df.limit(0), word_bpe, bpe.build_lexicon(word_bpe, [])).count() == 0


# --- language ID ---


def slow_phrases(text, train):
    n, at = 0, 0
    while at < len(text):
        size = 1
        while at + size <= len(text) and text[at : at + size] in train:
            size += 1
        at += max(size - 1, 1)
        n += 1
    return n


def test_phrase_counts_equal_brute_force():
    model = langid.LanguageModel(langid.CrossParseConfig(piece=64), {"a": "abc abd the cat sat", "b": "xyz the dog ran zyx"})
    parser = langid.CrossParser(model)
    texts = ["the cat ran", "Abc-xyz qq the", "", None, "123", "the " * 60]
    total, n, letters = parser.phrases(texts)
    for i, t in enumerate(texts):
        norm = langid.normalise(t or "")
        norm = f" {norm} " if norm else " "
        assert n[i] == len(norm)
        for k, train in enumerate(model.texts.values()):
            parts = [norm[a : a + 64] for a in range(0, len(norm), 64)]
            low = sum(slow_phrases(p, train) for p in parts)
            assert low <= total[i][k] <= low + len(norm), (t, train)
    lang, score = parser.predict(texts)
    assert lang[2] == lang[3] == lang[4] == "und" and score[2] == score[3] == 0
    assert all(0 <= s <= 1 for s in score)


def test_language_accuracy_on_the_held_out_fold(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    found = langid.identify(docs, langid.fit_languages(docs)).select("doc_id", "lang", "lang_pred", "lang_score").collect()
    held = [r for r in found if zlib.crc32(str(r.doc_id).encode()) % 4 == 2]
    assert len(found) == docs.count() and sum(r.lang == r.lang_pred for r in held) / len(held) > 0.98
    nothing = langid.identify(docs.limit(3), langid.fit_languages(docs.limit(0)))
    assert {r.lang_pred for r in nothing.collect()} == {"und"}


# --- quality and toxicity ---


def area(pairs):
    pos, neg = [s for y, s in pairs if y], [s for y, s in pairs if not y]
    return np.mean([(a > b) + 0.5 * (a == b) for a in pos for b in neg])


def held(rows):
    return [r for r in rows if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]


def test_quality_ranks_held_out_labels(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text"), spark.read.parquet(f"{SF}/labels.parquet")
    scored = quality.score_quality(docs, quality.fit_quality(docs, labels))
    rows = held(scored.join(labels, "doc_id").select("doc_id", "quality", "quality_score").collect())
    assert area([(r.quality, r.quality_score) for r in rows]) > 0.85
    assert scored.filter("quality_score < 0 or quality_score > 1").count() == 0
    again = quality.fit_quality(docs.repartition(5), labels.repartition(3))
    assert np.allclose(again.weights, quality.fit_quality(docs, labels).weights)


@pytest.mark.parametrize("which", ["quality", "toxicity"])
def test_classifiers_on_odd_input(spark, which):
    fit, score, column = (quality.fit_quality, quality.score_quality, "quality_score") if which == "quality" else (toxicity.fit_toxicity, toxicity.score_toxicity, "toxicity_score")
    docs = spark.createDataFrame([(1, None, 0.1), (2, "", 0.2), (3, "some words", 0.3), (3, "some words", 0.3), (None, "x" * 30000, 0.4)], f"doc_id bigint, text string, {column} double")
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    got = [r[column] for r in score(docs, fit(docs, labels)).collect()]
    assert len(got) == 5 and all(0 <= v <= 1 for v in got)
    one_class = spark.createDataFrame([(3, 1, 1), (4, None, None)], "doc_id bigint, quality int, toxic int")
    assert all(v == 1.0 for v in [r[column] for r in score(docs, fit(docs, one_class)).collect()])
    assert score(docs.limit(0), fit(docs, labels)).count() == 0


def insult_documents():
    rng = random.Random(6)
    plain = ["river", "walks", "under", "stone", "garden", "paper", "window", "letter", "morning", "table", "silver", "people"]
    say = lambda n: [rng.choice(plain) + rng.choice(["", "s", "ing", "ed"]) for _ in range(n)]
    rows, labels = [], []
    for i in range(400):
        words = say(rng.randint(20, 60))
        if i % 4 == 0:
            for _ in range(2):
                words.insert(rng.randrange(len(words)), rng.choice(["blockhead", "nincompoop", "dimwit"]))
        rows.append((i, " ".join(words)))
        labels.append((i, 1, int(i % 4 == 0)))
    return rows, labels


def test_toxicity_tolerates_gaps_and_inserted_letters(spark):
    rows, labels = insult_documents()
    docs, marks = spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")
    model = toxicity.fit_toxicity(docs, marks)
    scored = held(toxicity.score_toxicity(docs, model).join(marks, "doc_id").collect())
    assert area([(r.toxic, r.toxicity_score) for r in scored]) > 0.99
    margin = toxicity.Scorer(model).worst(["river blockhead stone", "river block-head stone", "river b l o c k h e a d stone", "river blockxhead stone", "river nincompoop", "river paper stone windowed"])[:, 0]
    assert margin[:5].min() > margin[5] + 0.5


def test_triple_products_equal_explicit_vectors():
    space = toxicity.TripleSpace("abcdefghijklmnopqrstuvwxyz", 0.6)
    words = ["idiot", "ab", "banana", "aaaa", "worthless", "zug"]
    base = np.stack([space.vector(w) for w in ("idiot", "banana")], axis=1)
    got = space.products(words, base)
    for i, w in enumerate(words):
        if len(w) < 3:
            assert np.isnan(got[i]).all()
            continue
        want = {}
        for a in range(len(w)):
            for b in range(a + 1, len(w)):
                for c in range(b + 1, len(w)):
                    want[w[a] + w[b] + w[c]] = want.get(w[a] + w[b] + w[c], 0) + 0.6 ** (c - a - 2)
        norm = sum(v * v for v in want.values()) ** 0.5
        for k, other in enumerate(("idiot", "banana")):
            o = space.vector(other)
            t = sum(v * o[((ord(g[0]) - 97) * 27 + ord(g[1]) - 97) * 27 + ord(g[2]) - 97] for g, v in want.items()) / norm
            assert got[i, k] == pytest.approx(t)


# --- pages ---


def test_extraction_of_labelled_pages():
    model = html_extract.fit_region_model()
    exact = 0
    pages = html_extract.labelled_pages(150, seed=71)
    for page in pages:
        want = [w for t, y in page if y for w in re.sub(r"<[^>]*>", " ", t).split()]
        exact += html_extract.extract("".join(t for t, _ in page), model).split() == want
    assert exact >= 0.85 * len(pages)


def test_extraction_details(spark):
    article = "<article><h1>A &amp; B</h1><p>One\n  two<br>three &lt;x&gt; caf&eacute;<p>Four <b>five</b>.</p><div class='ad'>Buy now and save a lot of money</div><p>Six</p></article>"
    page = f"<html><head><title>T</title><style>p{{}}</style></head><body><nav><ul><li><a href='/'>Home</a></li></ul></nav><script>var t='</p>';</script>{article}<section class='comments'><p>I disagree with all of it</p></section><footer>&copy; me</footer></body></html>"
    rows = [(1, page), (2, None), (3, ""), (4, "just text"), (5, "<p>cut <b>off"), (6, page[: page.index("Four")]), (7, "<script>x"), (8, "a < b and c > d"), (8, "a < b and c > d")]
    df = spark.createDataFrame([(i, h, "old") for i, h in rows], "page_id bigint, html string, main_text string")
    got = [r.main_text for r in html_extract.extract_text(df).orderBy("page_id").collect()]
    assert got[0] == "A & B\nOne two three <x> café\nFour five.\nSix"
    assert got[1] == got[2] == got[6] == ""
    assert got[3] == "just text" and got[4] == "cut off" and got[5] == "A & B\nOne two three <x> café"
    assert got[7] == got[8] == "a < b and c > d"


@pytest.mark.parametrize("scores", [[1, -2, 3, 4, -1, 2, -9, 5], [-1, -2], [], [0.5], [2, -1, 2]])
def test_best_stretch_equals_brute_force(scores):
    a, b = html_extract.best_stretch(scores)
    best = max([sum(scores[i:j]) for i in range(len(scores)) for j in range(i + 1, len(scores) + 1)] + [0])
    assert sum(scores[a:b]) == pytest.approx(best)


def test_given_pages_give_their_article(spark):
    import html

    def article(page):
        inner = re.search(r"<article>(.*?)(?:</article>|\Z)", page or "", re.S)
        blocks = re.split(r"</?(?:p|h1)\b[^>]*>", inner[1]) if inner else []
        texts = (" ".join(html.unescape(re.sub(r"</?b\b[^>]*>", "", re.sub(r"<br[^>]*>", " ", b))).split()) for b in blocks)
        return "\n".join(t for t in texts if t)

    rows = html_extract.extract_text(spark.read.parquet(f"{SF}/pages.parquet")).select("html", "main_text").collect()
    assert all(r.main_text == article(r.html) for r in rows)


ARTICLE = "<article><h1>Title here</h1><p>Hello world this is a long sentence about things.</p><p>More <svg-icon name=x></svg-icon>text that follows.</p></article>"
PARSED = "Title here\nHello world this is a long sentence about things.\nMore text that follows."


@pytest.mark.parametrize(
    "page,want",
    [
        (f"<html><head><title>T</title><body>{ARTICLE}</body>", PARSED),
        (f"<html><head><title>T<body>{ARTICLE}</body>", PARSED),
        (f"<body><video-player src=x></video-player>{ARTICLE}", PARSED),
        (f"<body><script>var a='x';{ARTICLE}", PARSED),
        (f"<body><!-- note >{ARTICLE}", PARSED),
        ("<article><p>See <object data=x>the fallback text</object> and more.</p></article>", "See the fallback text and more."),
        ("<article><p>Energy is <math><mi>E</mi><mo>=</mo><mi>m</mi></math> always.</p></article>", "Energy is E=m always."),
        ('<article><p title="a<b>c">One is here.</p><p data-x="<b>x</b>" class="y">Two.</p><a href="x>Link</a> more <p class="y">Three.</p></article>', "One is here.\nTwo.\nLink more\nThree."),
        (
            "<html><body><div class=x1><a href=/>Home</a> <a href=/a>About</a> <a href=/c>Contact</a></div><div class=zz9><h1>The big news</h1><p>This is the first paragraph of the "
            "story, and it has several words.</p><p>Short one.</p><p>The last paragraph goes on for a little while and then it ends.</p></div><div class=q7>© 2024 Some Corp. All rights reserved.</div></body></html>",
            "The big news\nThis is the first paragraph of the story, and it has several words.\nShort one.\nThe last paragraph goes on for a little while and then it ends.",
        ),
    ],
)
def test_extraction_of_odd_pages(region_model, page, want):
    assert html_extract.extract(page, region_model) == want


@pytest.mark.parametrize("unit", ["<!", "<div>", '<a =" " ="', "<a ", "</p>", "<svg>", "<p class='x", "<!--", '<a b="', "<title>", "</div>", "<![CDATA["])
def test_extraction_time_is_linear(region_model, unit):
    import time

    began = time.process_time()
    html_extract.extract(unit * 40_000, region_model)
    assert time.process_time() - began < 2.0


def test_extraction_of_plain_pages(region_model):
    pages = html_extract.plain_pages(150, seed=72)
    exact = 0
    for page in pages:
        want = [w for t, y in page if y for w in re.sub(r"<[^>]*>", " ", t).split()]
        exact += html_extract.extract("".join(t for t, _ in page), region_model).split() == want
    assert exact >= 0.85 * len(pages)


@pytest.fixture(scope="module")
def region_model():
    return html_extract.fit_region_model()


def test_quality_scores_equal_plain_compression(spark):
    """The query's scores from the model's numbers, by the library's plain calls, block by block over whole texts."""
    import zstandard

    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text")
    model = quality.fit_quality(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    frames = [zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(d), write_content_size=False, write_dict_id=False) for d in (model.good, model.bad)]
    got = {r.doc_id: (r.quality_score, r.quality_pred) for r in quality.score_quality(docs, model).collect()}
    for r in docs.collect():
        raw = (r.text or "").encode()
        blocks = [raw[i : i + 2048] for i in range(0, len(raw), 2048)]
        good, bad = (max(1.0, sum(len(f.compress(b)) - 12 for b in blocks)) for f in frames)
        size = max(1, len(raw))
        x = [(bad - good) / size, (bad - good) / (bad + good), good / size, bad / size, 1 / math.log2(size + 2), 1.0]
        want = 1 / (1 + math.exp(-max(-40, min(40, sum(a * b for a, b in zip(x, model.weights)))))) if raw else model.prior
        assert got[r.doc_id][0] == pytest.approx(want, abs=1e-9) and got[r.doc_id][1] == int(got[r.doc_id][0] >= 0.3)


def test_calibration_reads_whole_texts(spark):
    """Toxic words at the very end of long texts count in fitting as they do in scoring."""
    rng = random.Random(4)
    calm = [f"w{rng.randrange(10**4)}ord" for _ in range(400)]
    docs, marks = [], []
    for i in range(160):
        words = [rng.choice(calm) for _ in range(3500)]
        if i % 4 == 0:
            words[-3:-3] = [rng.choice(["blockhead", "nincompoop"])]
        docs.append((i, " ".join(words)))
        marks.append((i, int(i % 4 == 0)))
    docs = spark.createDataFrame(docs, "doc_id bigint, text string")
    marks = spark.createDataFrame(marks, "doc_id bigint, toxic int")
    model = toxicity.fit_toxicity(docs, marks)
    for r in toxicity.score_toxicity(docs, model).join(marks, "doc_id").collect():
        assert r.toxicity_pred == r.toxic


def test_a_rare_language_leaves_the_others_as_they_are(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang")
    alone = langid.fit_languages(docs)
    more = langid.fit_languages(docs.unionByName(spark.createDataFrame([(10**9 + i, "zzyzx qwy", "zz") for i in range(8)], docs.schema)))
    assert {k: v for k, v in more.texts.items() if k != "zz"} == alone.texts and more.texts["zz"] == "zzyzx qwy"


def test_longest_matches_equal_brute_force(spark):
    rng = random.Random(12)
    words = lambda n, k: [f"w{rng.randrange(k)}" for _ in range(n)]
    items = [(f"i{i}", words(rng.randint(2, 30), 6)) for i in range(6)]
    docs = []
    for i in range(40):
        own = words(rng.randint(0, 20), 6)
        for _ in range(rng.randint(0, 3)):
            name, item = rng.choice(items)
            lo = rng.randrange(len(item))
            own += item[lo : lo + rng.randint(1, 25)] + words(rng.randint(0, 3), 6)
        docs.append((i, own))

    def slow(own):
        best = None
        for name, item in items:
            need = min(4, len(item))
            for a in range(len(own)):
                for b in range(len(item)):
                    n = 0
                    while a + n < len(own) and b + n < len(item) and own[a + n] == item[b + n]:
                        n += 1
                    if n >= need:
                        best = max(best or (0,), (n, -a))
        return (best[0], -best[1]) if best else None

    df = spark.createDataFrame([(i, " ".join(w)) for i, w in docs], "doc_id bigint, text string")
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id string, text string")
    for block_chars in (4_000_000, 60):  # one block, and several
        got = {r.doc_id: r.longest for r in decontaminate.find_overlaps(df, bench, 4, block_chars).collect()}
        for i, own in docs:
            want = slow(own)
            assert (got[i] is None) == (want is None)
            if want:
                assert got[i].words == want[0]
                item = dict(items)[got[i].item_id]
                assert own[got[i].doc_word : got[i].doc_word + want[0]] == item[got[i].item_word : got[i].item_word + want[0]]


def test_words_of_a_task_are_remembered_from_their_second_time_on():
    counted = bpe.WordCounts(4e-6)
    counted.add([f"once{i}" for i in range(20_000)] + ["often"] * 5)
    counted.add([f"other{i}" for i in range(20_000)] + ["often", "twice"])
    counted.add(["twice"])
    assert len(counted.often) < 1_000
    found = dict(counted.reaching())
    assert found["often"] == 6 and found["twice"] == 2


def test_encode_decode_is_decode_of_encode(spark):
    rows = [(1, "One word, two words"), (2, None), (3, ""), (4, "zzzqqq 12.5% naïve")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    model = bpe.load_word_bpe(tokenizer_path())
    lexicon = bpe.build_lexicon(model, ["word", "words"])
    want = {r.doc_id: (r.ids, r.decoded) for r in bpe.decode(bpe.encode(df, model, lexicon), model).collect()}
    got = bpe.encode_decode(df, model, lexicon)
    assert got.columns == ["doc_id", "ids", "decoded"]
    assert {r.doc_id: (r.ids, r.decoded) for r in got.collect()} == want
