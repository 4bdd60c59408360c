"""Main text of web pages by a maximum-scoring subsequence.

A page is a sequence of words and tags. Words score by how likely text in their surroundings (open elements, their class,
id and role words, whether the page has an article or main element around them) is main text; tags score negative, each
by how often text on its other side is not. On pages without an article or main element the words' own block counts
too: how long it is, how much of it is links, whether it ends like a sentence. The weights come from labelled pages. One
linear scan finds the contiguous stretch with the highest sum; text inside it whose surroundings are not main text (an
advert between two paragraphs) is left out. Paragraph and inline tags cost next to nothing, so short paragraphs at
either end stay.

Text of the result: character references are decoded, white space inside a block becomes one space, blocks are trimmed
and joined by one line feed in page order. Scripts, styles, comments and other invisible elements have no text.

Scale: one narrow pass, one page at a time, in time linear in the page; the model is a few hundred numbers.

Nulls and edge cases: a null or empty page, or one without main text, gives the empty text; markup that is cut off or
never closed is read as far as it goes (an invisible element without an end tag ends where the next block begins, a
comment without an end at the next ``>``); a page without any tag is one block; repeated rows repeat; an empty table
gives an empty result; other columns stay.
"""

from __future__ import annotations

import html
import random
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tufilter.llm.common import checked_broadcast, fit_logistic, map_arrow

# fixed values: element names by their part in a page
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea iframe noembed noframes".split())  # what is inside is no markup
UNSEEN = RAW | frozenset("noscript template svg select canvas audio video".split())
BLOCKS = frozenset(
    "address article aside blockquote body caption center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li "
    "main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split()
)
TRACKED = BLOCKS - frozenset("p li h1 h2 h3 h4 h5 h6 dd dt hr html body td th tr tbody thead tfoot head pre caption figcaption summary legend".split())
MAIN = frozenset(("article", "main"))
BESIDE = frozenset(("aside", "nav", "footer", "form"))  # text in these is none of the main element's, wherever they open
INLINE = frozenset("p b i em strong br span a h1 h2 h3 h4 h5 h6 li td th tr u code sup sub img blockquote pre".split())

# a quoted value may hold anything if it follows an equals sign and is followed as the end of a value is
_TAG = re.compile(r"""<(?P<end>/?)(?P<name>[a-zA-Z][^\s/><"'=]*)(?P<rest>(?:[^<>"'=]++|=\s*+(?:"[^"]*+"(?=[\s/>])|'[^']*+'(?=[\s/>]))?+|"[^"<>]*+"|'[^'<>]*+'|["'])*+)(?P<close>>?)""")
_LOOSE_TAG = re.compile(r"""<(?P<end>/?)(?P<name>[a-zA-Z][^\s/><"'=]*)(?P<rest>[^<>]*+)(?P<close>>|\Z)""")
_NEXT_BLOCK = re.compile(rf"<(?:{'|'.join(sorted(BLOCKS))}|/head)(?=[\s/>])", re.I)
_ATTRIBUTE = re.compile(r"""\b(class|id|role|aria-label|hidden)\b(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+)))?""", re.I)
_WORDS = re.compile(r"[a-z]+")


class Token(NamedTuple):
    """A run of text (name is empty), or a tag."""

    name: str
    end: bool
    text: str  #: the text, or what follows the tag's name


def tokens(page: str) -> Iterator[Token]:
    """Text and tags of a page in order, without comments and invisible elements. Each place is looked at a bounded
    number of times: what was searched to the end of the page in vain is not searched again."""
    size, start, at, loose = len(page), 0, 0, 0
    missing: set[str] = set()

    def find(what: str, place: int) -> int:
        found = -1 if what in missing else page.find(what, place)
        if found < 0:
            missing.add(what)
        return found

    def after(name: str, place: int) -> int:
        """Where an invisible element ends: at its end tag, or else where the next block begins."""
        ends = None if name in missing else re.compile(rf"</{re.escape(name)}(?=[\s/>])", re.I).search(page, place)
        if ends is None:
            missing.add(name)
            ends = _NEXT_BLOCK.search(page, place)
        return ends.start() if ends else size

    while True:
        i = page.find("<", at)
        if i < 0 or i + 1 >= size:
            break
        follows = page[i + 1]
        letter = page[i + 2 : i + 3] if follows == "/" else follows
        if letter.isascii() and letter.isalpha():
            tag = _LOOSE_TAG.match(page, i) if i < loose else _TAG.match(page, i)
            if tag and not tag["close"] and i >= loose and tag.end() < size:
                loose = tag.end()
                tag = _LOOSE_TAG.match(page, i)
            if tag is None:  # a sign before a letter, no tag
                at = i + 1
                continue
            if i > start:
                yield Token("", False, page[start:i])
            name = tag["name"].lower()
            yield Token(name, bool(tag["end"]), tag["rest"])
            start = at = tag.end()
            if name in UNSEEN and not tag["end"] and not (name not in RAW and tag["rest"].endswith("/")):
                start = at = after(name, at)
            continue
        if follows not in "!?/":
            at = i + 1
            continue
        opening = page[i : i + 9]
        end, skip = -1, 1
        if opening.startswith("<!--"):
            end, skip = find("-->", i + 4), 3
        elif opening == "<![CDATA[":
            end, skip = find("]]>", i + 9), 3
        if end < 0:
            end, skip = find(">", i + 1), 1
        if end < 0:
            at = i + 1
            continue
        if i > start:
            yield Token("", False, page[start:i])
        if opening == "<![CDATA[" and skip == 3:
            yield Token("", False, page[i + 9 : end])
        start = at = end + skip
    if start < size:
        yield Token("", False, page[start:])


class Piece(NamedTuple):
    """A run of text, with what is around it, or a tag (text is None), with what is around its element."""

    text: str | None
    around: frozenset[str]
    block: int
    tag: str = ""
    length: frozenset[str] = frozenset()  #: what says how long the text's block is


def marks_of(rest: str) -> tuple[str, ...]:
    """Class, id and role words of a start tag's attributes."""
    out = []
    for name, *values in _ATTRIBUTE.findall(rest):
        if name.lower() == "hidden":
            out.append("hidden")
        out += _WORDS.findall("".join(values).lower())
    return tuple(out)


class Open(NamedTuple):
    """An open element: what is around its text, and which elements beside main text it is in."""

    name: str
    around: frozenset[str]
    beside: frozenset[str]
    inside: bool


NOTHING: frozenset[str] = frozenset()


def pieces(page: str, known: frozenset[str] | None = None) -> list[Piece]:
    """The page's text runs and tags in order; runs know what is around them (of ``known``, if given) and their block."""
    parsed = list(tokens(page))
    has_main = any(t.name in MAIN and not t.end for t in parsed)
    cut = (lambda s: s) if known is None else known.intersection
    out: list[Piece] = []
    root = Open("", frozenset(["beside main" if has_main else "no main"]), NOTHING, False)
    stack, count = [root], defaultdict(int)
    links, block, opened = 0, 0, {0: ""}
    for name, end, text in parsed:
        top = stack[-1]
        if not name:
            if text.isspace():
                out.append(Piece(" ", NOTHING, block))
            else:
                out.append(Piece(text, top.around | {"link"} if links else top.around, block))
            continue
        if name in BLOCKS:
            block += 1
            opened[block] = "" if end else name
        elif name == "br":
            out.append(Piece(" ", NOTHING, block))
        if name == "a":
            links = 0 if end else 1
        if end:
            if count[name]:
                while stack[-1].name != name:
                    count[stack.pop().name] -= 1
                stack.pop()
                count[name] -= 1
            out.append(Piece(None, stack[-1].around, block, "/" + name))
            continue
        if name in BLOCKS and top.name == "p":
            count["p"] -= 1
            stack.pop()
            top = stack[-1]
        out.append(Piece(None, top.around, block, name))
        if name in VOID or text.endswith("/"):
            continue
        words = marks_of(text) if text else ()
        if name not in TRACKED and not words:
            continue
        beside = top.beside | {f"<{name}>"} if name in BESIDE else top.beside
        if name in MAIN:  # what is outside an article says little
            around = frozenset(["inside main", *beside, *["main:" + w for w in words]])
        elif top.inside and name == "header":  # an article's own header holds its title
            around = top.around | set(words)
        else:
            around = top.around | {f"<{name}>", *words}
        stack.append(Open(name, frozenset(cut(around)), beside, top.inside or name in MAIN))
        count[name] += 1
    return out if has_main else _with_blocks(out, opened)


def _with_blocks(parts: list[Piece], opened: dict[int, str]) -> list[Piece]:
    """Text runs with what their whole block is like: length, links, end, element."""
    words, linked, last = defaultdict(int), defaultdict(int), {}
    for p in parts:
        if p.text is not None and p.around:
            n = len(p.text.split())
            words[p.block] += n
            linked[p.block] += n * ("link" in p.around)
            last[p.block] = p.text
    like: dict[int, tuple[frozenset[str], frozenset[str]]] = {}
    for b, n in words.items():
        share = linked[b] / max(n, 1)
        marks = [f"block:links>{t}" for t in (0.0, 0.3, 0.6, 0.9) if share > t]
        text = last[b].rstrip()
        if text.endswith((".", "!", "?", ":", ";", "…", "\"", "”", "»", "。")):
            marks.append("block:sentence")
        if "©" in text or "&copy" in text:
            marks.append("block:copyright")
        if opened[b]:
            marks.append(f"block:<{opened[b]}>")
        like[b] = frozenset(marks), frozenset(f"words<{t}" for t in (4, 8, 12, 20) if n < t)
    return [p if p.text is None or not p.around else p._replace(around=p.around | like[p.block][0], length=like[p.block][1]) for p in parts]


@dataclass
class RegionModel:
    words: dict[str, float]  # weight of each thing around a text run
    base: float
    tags: dict[str, float]  # score of each tag, negative; of pages without main element under tag|plain
    other_tag: float

    @property
    def known(self) -> frozenset[str]:
        return frozenset(self.words) | {"inside main", "beside main", "no main", "link"}

    def word_score(self, around: frozenset[str]) -> float:
        """Score of one word: between -1 and 1."""
        return float(np.tanh(self.base + sum(self.words.get(a, 0.0) for a in around)))


def best_stretch(scores: list[float]) -> tuple[int, int]:
    """Bounds of the contiguous stretch with the largest sum (0, 0 if none is positive); the first one of equals."""
    best, bounds, total, start = 0.0, (0, 0), 0.0, 0
    for i, s in enumerate(scores):
        if total <= 0.0:
            total, start = 0.0, i
        total += s
        if total > best:
            best, bounds = total, (start, i + 1)
    return bounds


def extract(page: str | None, model: RegionModel, cache: dict[frozenset[str], float] | None = None) -> str:
    parts = pieces(page or "", model.known)
    cache = {} if cache is None else cache

    def score(around: frozenset[str]) -> float:
        if around not in cache:
            cache[around] = model.word_score(around)
        return max(0.0, cache[around])

    plain = any("no main" in p.around for p in parts)
    scores = []
    for p in parts:
        if not p.around:
            scores.append(0.0)
        elif p.text is not None:
            # text that is not main text is left out below; inside the stretch it does not count against the main text
            scores.append(score(p.around | p.length if p.length else p.around) * len(p.text.split()))
        elif plain:
            scores.append(min(-0.02, model.tags.get(p.tag + "|plain", model.other_tag)))
        else:
            # a tag deep in main text, or deep in an element that is none, hardly counts
            word = score(p.around)
            deep = word if word > 0.0 else float(len(p.around) > 1)
            scores.append(min(-0.02, model.tags.get(p.tag, model.other_tag) * (1.0 - deep)))
    # the length of a block says where main text is, not whether a short block inside it belongs to it
    keep = [score(p.around) if p.text is not None and p.around else 0.0 for p in parts]
    first, last = best_stretch(scores)
    if first == last:
        first, last = best_stretch([k * len(p.text.split()) if k else 0.0 for p, k in zip(parts, keep)])
    blocks: dict[int, list[str]] = defaultdict(list)
    for p, k in zip(parts[first:last], keep[first:last]):
        if p.text is not None and (not p.around or k > 0.0):
            blocks[p.block].append(p.text)
    texts = (" ".join(html.unescape("".join(t)).split()) for _, t in sorted(blocks.items()))
    return "\n".join(t for t in texts if t)


# --- labelled pages and weights --------------------------------------------------------------------------------------

# fixed values: class, id and role words of what surrounds main text
SURROUNDS = {
    "nav": "nav navigation navbar menu breadcrumb breadcrumbs toc pagination pager skip links",
    "header": "header masthead banner site branding logo topbar toolbar",
    "footer": "footer contentinfo copyright legal colophon bottom",
    "aside": "sidebar aside complementary related recommended widget trending popular tags rail",
    "advert": "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion adsense",
    "notice": "notice cookie cookies consent alert alertdialog gdpr banner popup modal overlay dialog disclaimer warning message announcement paywall",
    "form": "form newsletter subscribe subscription signup login search contact feedback poll",
    "comments": "comments comment discussion reply replies respond disqus responses reactions",
    "share": "share sharing social follow",
}
MAIN_WORDS = "content article post entry story body text main page container wrapper prose"
_ELEMENT = {"nav": "nav", "header": "header", "footer": "footer", "aside": "aside", "form": "form"}


def labelled_pages(n: int = 1000, seed: int = 5) -> list[list[tuple[str, bool]]]:
    """Pages made from common layouts; each is a list of stretches of markup, labelled main text or not."""
    rng = random.Random(seed)
    say = lambda lo, hi: " ".join("".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 9))) for _ in range(rng.randint(lo, hi)))
    main_words = MAIN_WORDS.split()

    def around(kind: str) -> str:
        name, words = _ELEMENT.get(kind, ""), SURROUNDS[kind].split()
        plain = name and rng.random() < 0.5
        name = name if name and rng.random() < 0.7 else rng.choice(["div", "section", "aside", "div", "ul", "p"])
        mark = "" if plain and name == _ELEMENT.get(kind) else f' {rng.choice(["class", "id", "class", "role"])}="{rng.choice(words)}"'
        if name == "p" and kind in ("nav", "share", "comments"):
            name = "div"  # a paragraph cannot hold blocks
        if kind in ("nav", "share") or (name != "p" and rng.random() < 0.3):
            inner = "<ul>" + "".join(f'<li><a href="#">{say(1, 3)}</a></li>' for _ in range(rng.randint(3, 9))) + "</ul>"
        elif kind == "comments":
            one = rng.choice(["div", "article", "li", "section"])
            inner = "".join(f'<{one} class="{rng.choice(words)}"><p>{say(4, 40)}</p></{one}>' for _ in range(rng.randint(1, 5)))
        else:
            inner = f"<p>{say(3, 40)}</p>" if rng.random() < 0.5 and name != "p" else say(3, 30)
        return f"<{name}{mark}>{inner}</{name}>"

    out = []
    for _ in range(n):
        page: list[tuple[str, bool]] = [(f"<!DOCTYPE html><html><head><title>{say(2, 8)}</title></head><body>", False)]
        before = [k for k in ("header", "nav", "notice", "advert", "form", "share") if rng.random() < 0.5]
        after = [k for k in ("share", "aside", "comments", "advert", "form", "nav", "footer") if rng.random() < 0.5]
        page += [(around(k), False) for k in before]
        outer = rng.choice(["article", "main", "article", "div", "section", "main-article", "bare"])
        opening = {"main-article": "<main><article>"}.get(outer, f"<{outer}>" if outer in MAIN and rng.random() < 0.6 else f'<{outer} class="{rng.choice(main_words)}">')
        closing = {"main-article": "</article></main>"}.get(outer, f"</{outer}>")
        if outer == "bare":
            opening = closing = ""
        page.append((opening, False))
        if rng.random() < 0.8:
            page.append((f"<h1>{say(3, 12)}</h1>", True))
        for _ in range(rng.randint(1, 12)):
            kind = rng.random()
            if kind < 0.75:
                text = say(1, 60)
                if rng.random() < 0.3:
                    text += f' <a href="#">{say(1, 3)}</a> <b>{say(1, 3)}</b> ' + say(1, 9)
                text += rng.choice([".", ".", "!", "?", ""])
                page.append((f"<p>{text}" + ("</p>" if rng.random() < 0.8 else ""), True))
            elif kind < 0.85:
                page.append(("<ul>" + "".join(f"<li>{say(1, 12)}</li>" for _ in range(rng.randint(2, 6))) + "</ul>", True))
            elif kind < 0.92:
                page.append((f"<h2>{say(1, 6)}</h2>", True))
            else:
                page.append((around(rng.choice(["advert", "aside", "form", "notice", "share"])), False))
        page.append((closing, False))
        page += [(around(k), False) for k in after]
        page.append(("</body></html>", False))
        out.append(page)
    return out


def plain_pages(n: int = 1000, seed: int = 6) -> list[list[tuple[str, bool]]]:
    """Pages whose class names say nothing and that have no article or main element."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 9)))
    say = lambda lo, hi: " ".join(word() for _ in range(rng.randint(lo, hi)))
    name = lambda: "".join(rng.choice("abcdefghjkmnpqrstvwxyz") for _ in range(rng.randint(1, 3))) + str(rng.randint(0, 99))
    mark = lambda: rng.choice(["", f' class="{name()}"', f' class="{name()} {name()}"', f' id="{name()}"'])
    sentences = lambda lo, hi: " ".join(say(3, 18).capitalize() + rng.choice("....!?") for _ in range(rng.randint(lo, hi)))
    link = lambda lo, hi: f'<a href="/{word()}">{say(lo, hi)}</a>'

    def menu() -> str:
        links = [link(1, 3) for _ in range(rng.randint(2, 9))]
        shape = rng.random()
        if shape < 0.5:
            return f"<ul{mark()}>" + "".join(f"<li>{x}</li>" for x in links) + "</ul>"
        return f"<div{mark()}>" + rng.choice([" ", " | ", ""]).join(links) + "</div>"

    def side() -> str:
        return f"<div{mark()}><h3>{say(1, 3)}</h3>" + (menu() if rng.random() < 0.6 else "".join(f"<p>{link(3, 9)}</p>" for _ in range(rng.randint(1, 5)))) + "</div>"

    out = []
    for _ in range(n):
        page: list[tuple[str, bool]] = [(f"<!DOCTYPE html><html><head><title>{say(2, 8)}</title></head><body>", False)]
        if rng.random() < 0.7:
            page.append((f"<div{mark()}>{rng.choice([word(), link(1, 3), f'<span>{say(1, 4)}</span>'])}</div>", False))
        for _ in range(rng.choice([0, 1, 1, 1, 2])):
            page.append((menu(), False))
        if rng.random() < 0.2:
            page.append((side(), False))
        outer = rng.choice(["div", "div", "section", "td", "div div"]).split()
        page.append(("".join(f"<{o}{mark()}>" for o in outer), False))
        if rng.random() < 0.7:
            page.append((f"<h{rng.choice('12')}>{say(2, 10)}</h1>", True))
        for k in range(rng.randint(2, 14)):
            kind = rng.random()
            if kind < 0.72 or not k:
                text = sentences(1, 6) if rng.random() < 0.85 else say(4, 40)
                if rng.random() < 0.25:
                    text += f" {link(1, 4)} {sentences(1, 2)}"
                page.append((f"<p{mark()}>{text}" + ("</p>" if rng.random() < 0.8 else ""), True))
            elif kind < 0.8:
                page.append((f"<h2>{say(1, 6)}</h2>", True))
            elif kind < 0.88:
                page.append(("<ul>" + "".join(f"<li>{say(2, 14)}</li>" for _ in range(rng.randint(2, 6))) + "</ul>", True))
            elif kind < 0.94:
                page.append((f"<blockquote>{sentences(1, 3)}</blockquote>", True))
            else:
                page.append((menu(), False))
        page.append(("".join(f"</{o}>" for o in reversed(outer)), False))
        for _ in range(rng.choice([0, 1, 1, 2])):
            page.append((side(), False))
        if rng.random() < 0.8:
            page.append((f"<div{mark()}>{rng.choice(['© 2021 ', '&copy; ', 'Copyright © '])}{say(1, 4)}{rng.choice(['', '. All rights reserved.'])}</div>", False))
        if rng.random() < 0.5:
            page.append((menu(), False))
        page.append(("</body></html>", False))
        out.append(page)
    return out


def fit_region_model(pages: list[list[tuple[str, bool]]] | None = None) -> RegionModel:
    """Weights from labelled pages: a logistic model of what surrounds main words, and border rates of tags."""
    pages = labelled_pages(800) + plain_pages(500) if pages is None else pages
    rows: list[tuple[frozenset[str], bool, int]] = []
    seen: dict[str, int] = defaultdict(int)  # pages that have a thing around some text
    border: dict[str, list[int]] = defaultdict(lambda: [0, 0])
    for page in pages:
        text = "".join(t for t, _ in page)
        ends = np.cumsum([len(t) for t, _ in page])
        labels = [y for _, y in page]
        place = 0
        sequence: list[tuple[str, bool]] = []
        met: set[str] = set()
        for p in pieces(text):
            if p.text is None or not p.around:
                if p.tag:
                    sequence.append((p.tag + "|plain" * ("no main" in p.around), False))
                continue
            place = text.index(p.text, place)
            y = labels[int(np.searchsorted(ends, place, side="right"))]
            place += len(p.text)
            rows.append((p.around | p.length, y, len(p.text.split())))
            met |= rows[-1][0]
            sequence.append(("", y))
        for a in met:
            seen[a] += 1
        # a tag stands outside if no main text comes before it, or none after it
        main = [i for i, (tag, y) in enumerate(sequence) if not tag and y]
        for i, (tag, _) in enumerate(sequence):
            if tag:
                border[tag][0] += not main or i < main[0] or i > main[-1]
                border[tag][1] += 1
    names = sorted(a for a, n in seen.items() if n >= 5)  # names that hardly ever occur say nothing
    at = {a: i for i, a in enumerate(names)}
    x = np.zeros((len(rows), len(names)))
    for i, (around, _, _) in enumerate(rows):
        x[i, [at[a] for a in around if a in at]] = 1.0
    w = fit_logistic(x, np.array([y for _, y, _ in rows], dtype=float), ridge=2e-6)
    # a tag that always stands outside costs up to twelve words, a tag inside main text next to nothing
    cost = lambda tag: -0.02 - 12.0 * (max(0.0, (border[tag][0] + 0.5) / (border[tag][1] + 1.0) - 0.5) / 0.5) ** 2
    tags = {t: (-0.02 if t.removesuffix("|plain").lstrip("/") in INLINE else cost(t)) for t in border}
    for t in INLINE:
        for form in (t, "/" + t, t + "|plain", "/" + t + "|plain"):
            tags.setdefault(form, -0.02)
    return RegionModel(dict(zip(names, w[:-1].tolist())), float(w[-1]), tags, -0.5)


def extract_text(df: DataFrame, model: RegionModel | None = None, column: str = "html", into: str = "main_text") -> DataFrame:
    """``df`` with the main text of each page (a column of that name is replaced)."""
    spark = df.sparkSession
    df = df.drop(into)
    shared = checked_broadcast(spark, model or fit_region_model(), 1 << 16, "the region model")
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema] + [f"`{into}` string"])

    def make():
        cache: dict[frozenset[str], float] = {}

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            if len(cache) > 100_000:
                cache.clear()
            texts = [extract(p, shared.value, cache) for p in batch.column(batch.schema.names.index(column)).to_pylist()]
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(texts, pa.string())], [*batch.schema.names, into])

        return each

    return map_arrow(df, make, schema, column)
