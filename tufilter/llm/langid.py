"""Language identification by cross-parsing entropy.

For each language a bounded amount of labelled text becomes a suffix automaton. A text is parsed against it greedily:
each phrase is the longest match from the current place that occurs anywhere in the language's text. Phrases times the
bits that address a phrase (the logarithm of the training length), divided by the text's length, estimate the cross
entropy; the language that needs the fewest normalised phrases wins. The score is the winner's share of the posterior
that these code lengths imply.

Texts are lower-cased and everything but letters becomes one space. A text is parsed in pieces of ``piece`` characters,
all pieces of a batch at once, one table look-up per character and language; a piece border ends a phrase in every
language alike. Whole texts are read; one narrow pass, no shuffle. Fitting uses at most ``chars_per_language`` characters of each
language, in excerpts of a bounded hash sample of documents; a language with little text does not shorten the others.

Nulls and edge cases: a null text or one without letters is ``und`` with score 0; without any learned language
everything is ``und``; ties go to the language that sorts first; letters never seen in training end a phrase in every
language; documents with a null language or null id are not learned from; repeated rows repeat; an empty table gives an
empty result.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tufilter.llm.common import bounded_sample, checked_broadcast, held_out, map_arrow

HOLD_MODULUS, HOLD_REMAINDER = 4, 2
UNDECIDED = "und"


@dataclass(frozen=True)
class CrossParseConfig:
    chars_per_language: int = 16_000  #: training text of a language, at most
    max_total_chars: int = 512_000  #: over all languages; from 33 languages on the limit of each falls
    documents_per_language: int = 400
    excerpt: int = 300  #: characters read at a hashed place of each drawn document
    piece: int = 256


@dataclass(frozen=True)
class LanguageModel:
    config: CrossParseConfig
    texts: dict[str, str]  # language -> normalised training text


def normalise(text: str) -> str:
    return " ".join("".join(c if c.isalpha() else " " for c in text.lower()).split())


def fit_languages(docs: DataFrame, config: CrossParseConfig = CrossParseConfig()) -> LanguageModel:
    """Learn from text and non-null lang of documents outside the held-out fold."""
    usable = docs.filter(
        F.col("lang").isNotNull() & (F.col("lang") != UNDECIDED) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"), HOLD_MODULUS, HOLD_REMAINDER) & (F.length("text") > 0)
    )
    drawn = bounded_sample(usable.select("doc_id", "lang", "text"), "doc_id", "lang", config.documents_per_language)
    place = F.pmod(F.xxhash64("doc_id", F.lit(3)), F.greatest(F.length("text") - config.excerpt, F.lit(1)))
    rows = drawn.select("lang", F.substring(F.col("text"), (place + 1).cast("int"), F.lit(config.excerpt)).alias("t"), F.xxhash64("doc_id").alias("h")).collect()
    parts: dict[str, list[str]] = {}
    seen: set[str] = set()
    for r in sorted(rows, key=lambda r: (r.lang, r.h, r.t)):
        t = normalise(r.t)
        if t and t not in seen:
            seen.add(t)
            parts.setdefault(r.lang, []).append(t)
    # a language with less text keeps what it has: phrases are paid for by the logarithm of their language's own length
    limit = min(config.chars_per_language, config.max_total_chars // max(1, len(parts)))
    return LanguageModel(config, {lang: " ".join(parts[lang])[:limit] for lang in sorted(parts)})


def suffix_automaton(codes: list[int]) -> list[dict[int, int]]:
    """Transitions of the smallest automaton that accepts the factors of a sequence; state 0 is the start."""
    step: list[dict[int, int]] = [{}]
    link, size, last = [-1], [0], 0
    for c in codes:
        new = len(step)
        step.append({})
        size.append(size[last] + 1)
        link.append(0)
        at = last
        while at >= 0 and c not in step[at]:
            step[at][c] = new
            at = link[at]
        if at >= 0:
            other = step[at][c]
            if size[other] == size[at] + 1:
                link[new] = other
            else:  # split: a copy of the state for the shorter contexts
                copy = len(step)
                step.append(dict(step[other]))
                size.append(size[at] + 1)
                link.append(link[other])
                while at >= 0 and step[at].get(c) == other:
                    step[at][c] = copy
                    at = link[at]
                link[other] = link[new] = copy
        last = new
    return step


class CrossParser:
    """Tables of all languages, and phrase counts of many texts at once."""

    def __init__(self, model: LanguageModel):
        self.langs = list(model.texts)
        self.piece = model.config.piece
        letters = sorted(set("".join(model.texts.values())) | {" "})
        self.space = letters.index(" ") + 1
        self.width = len(letters) + 1  # code 0: a letter that no language has
        code = {c: i + 1 for i, c in enumerate(letters)}
        self.codes = np.full(0x110000, self.space, dtype=np.int16)
        alpha = np.fromiter((chr(c).isalpha() for c in range(0x20000)), dtype=bool, count=0x20000)
        self.codes[:0x20000][alpha] = 0
        self.codes[0x20000:0x32000] = 0  # further ideographs
        for c, i in code.items():
            self.codes[ord(c)] = i
        self.bits = np.array([math.log2(len(t) + 1) for t in model.texts.values()])
        self.tables = []
        for text in model.texts.values():
            states = suffix_automaton([code[c] for c in text])
            table = np.zeros((len(states), self.width), dtype=np.int32)
            for s, row in enumerate(states):
                table[s, list(row)] = list(row.values())
            self.tables.append(table.ravel())

    def phrases(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Phrases by text and language, characters parsed, and letters, of each text."""
        lowered = [" " + (t or "").lower() + " " for t in texts]
        sizes = np.fromiter(map(len, lowered), dtype=np.int64, count=len(texts))
        points = np.frombuffer("".join(lowered).encode("utf-32-le", "replace"), dtype=np.uint32)
        codes = self.codes[points]
        owner = np.repeat(np.arange(len(texts)), sizes)
        blank = codes == self.space
        keep = ~blank
        keep[1:] |= ~blank[:-1] | (owner[1:] != owner[:-1])
        keep[0] = True
        letters = np.bincount(owner[~blank], minlength=len(texts))
        codes, owner = codes[keep], owner[keep]
        n = np.bincount(owner, minlength=len(texts))
        first = np.cumsum(n) - n
        pieces = -(-n // self.piece)
        text_of = np.repeat(np.arange(len(texts)), pieces)
        number = np.arange(len(text_of)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start = first[text_of] + number * self.piece
        length = np.minimum(self.piece, first[text_of] + n[text_of] - start)
        order = np.argsort(-length, kind="stable")
        start, length, text_of = start[order], length[order], text_of[order]
        active = np.searchsorted(-length, -np.arange(self.piece), side="left")
        count = np.zeros((len(self.langs), len(start)), dtype=np.int64)
        state = np.zeros((len(self.langs), len(start)), dtype=np.int64)
        for k in range(int(length.max(initial=0))):
            m = active[k]
            c = codes[start[:m] + k].astype(np.int64)
            for lang, table in enumerate(self.tables):
                to = table[state[lang, :m] * self.width + c]
                ended = to == 0
                fresh = table[c]  # the phrase that starts here; 0 for a letter the language lacks, a phrase of its own
                count[lang, :m] += (ended & (state[lang, :m] != 0)).astype(np.int64) + (ended & (fresh == 0))
                state[lang, :m] = np.where(ended, fresh, to)
        count += state != 0  # the phrase that is open where a piece ends
        total = np.stack([np.bincount(text_of, weights=row, minlength=len(texts)) for row in count], axis=1)
        return total, n, letters

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        if not texts or not self.langs:
            return [UNDECIDED] * len(texts), np.zeros(len(texts))
        total, n, letters = self.phrases(texts)
        cost = total * self.bits  # bits to send the text by phrases of each language
        best = cost.argmin(axis=1)
        gap = np.minimum(cost - cost.min(axis=1, keepdims=True), 60.0)
        score = 1.0 / np.exp2(-gap).sum(axis=1)
        known = letters > 0
        return [self.langs[b] if k else UNDECIDED for b, k in zip(best.tolist(), known.tolist())], np.where(known, score, 0.0)


_parsers: dict[int, CrossParser] = {}


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """``docs`` with ``lang_pred`` and ``lang_score`` (columns of those names are replaced)."""
    spark = docs.sparkSession
    docs = docs.drop("lang_pred", "lang_score")
    shared = checked_broadcast(spark, model, sum(map(len, model.texts.values())) * 4, "the language model")
    key = hash(tuple(model.texts.items()))
    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema] + ["lang_pred string", "lang_score double"])

    def make():
        if key not in _parsers:  # a worker builds the automata once
            _parsers.clear()
            _parsers[key] = CrossParser(shared.value)
        parser = _parsers[key]

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            lang, score = parser.predict(batch.column(batch.schema.names.index("text")).to_pylist())
            return pa.RecordBatch.from_arrays([*batch.columns, pa.array(lang, pa.string()), pa.array(score)], [*batch.schema.names, "lang_pred", "lang_score"])

        return each

    return map_arrow(docs, make, schema, "text")


def is_held_out(doc_id: Column) -> Column:
    return held_out(doc_id, HOLD_MODULUS, HOLD_REMAINDER)
