"""Presence and similarity of entities in the two sides of a unit (columns only).

Eight kinds: tag, url, email, name, punct, number, capital, allcaps. Names are found without a model: capitalised words
after a lower-case word or a comma; German nouns are capitalised too, so there this kind is noisy.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from tufilter.functions.text import LETTER_RUN, WORD, extract_all, ratio

# fixed values: pattern and group of each kind
PATTERNS = {
    "tag": (r"<[A-Za-z/!][^<>]*>", 0),
    "url": (r"(?:https?://|www\.)[^\s<>\"]+", 0),
    "email": (r"[A-Za-z0-9._%+-]{1,64}@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", 0),
    "name": (r"[\p{Ll}\p{N},;:] (\p{Lu}[\p{L}\p{N}]+)", 1),
    "punct": (r"[^\s\p{L}\p{N}]", 0),
    "number": (r"[0-9]+(?:[.,][0-9]+)*", 0),
    "capital": (r"\p{Lu}", 0),
    "allcaps": (LETTER_RUN, 0),
}
KINDS = list(PATTERNS)
COSINE_KINDS = ["tag", "url", "email", "name", "punct", "number"]


def extract_entities(c: Column | str, kind: str, min_caps: int = 2) -> Column:
    """Values of a kind, in order, repeats included."""
    pattern, group = PATTERNS[kind]
    found = extract_all(c, pattern, group)
    return F.filter(found, lambda w: w.rlike(rf"^\p{{Lu}}{{{min_caps},}}$")) if kind == "allcaps" else found


def shared_names(src: Column | str, tgt: Column | str) -> Column:
    """Capitalised words that stand in both sides as they are."""
    return F.array_intersect(extract_all(src, r"\p{Lu}[\p{L}\p{N}]+"), extract_all(tgt, r"\p{Lu}[\p{L}\p{N}]+"))


def presence(c: Column | str, kind: str) -> Column:
    return (F.size(extract_entities(c, kind)) > 0).cast("int")


def entity_presence(src: Column | str, tgt: Column | str, kind: str, mode: str = "per_side") -> list[Column]:
    """Flags 1/0: one for each side, or one for either side."""
    a, b = presence(src, kind), presence(tgt, kind)
    if mode == "per_side":
        return [a.alias(f"src_{kind}"), b.alias(f"tgt_{kind}")]
    return [F.greatest(a, b).alias(f"has_{kind}")]


def bag_cosine(a: Column, b: Column, weighting: str = "count", empty: float = 0.0) -> Column:
    """Cosine of two bags of values; ``empty`` if both are empty, 0 if one is.

    ``a`` and ``b`` should be materialised columns: they are used several times.
    """
    if weighting == "binary":
        a, b = F.array_distinct(a), F.array_distinct(b)
    times = lambda bag, v: F.size(F.filter(bag, lambda x: x == v)).cast("double")
    dot = F.aggregate(F.array_distinct(a), F.lit(0.0), lambda acc, v: acc + times(a, v) * times(b, v))
    norm = lambda bag: F.aggregate(F.array_distinct(bag), F.lit(0.0), lambda acc, v: acc + times(bag, v) * times(bag, v))
    both = (F.size(a) == 0) & (F.size(b) == 0)
    return F.when(both, F.lit(empty)).otherwise(ratio(dot, F.sqrt(norm(a) * norm(b))))


def entity_cosine(src: Column | str, tgt: Column | str, kind: str, weighting: str = "count", empty: float = 0.0) -> Column:
    return bag_cosine(extract_entities(src, kind), extract_entities(tgt, kind), weighting, empty)


def _difference(a: Column, b: Column, absolute: bool) -> Column:
    d = ratio(a - b, a + b)
    return F.abs(d) if absolute else d


def caps_word_ratio(src: Column | str, tgt: Column | str, absolute: bool = False) -> Column:
    """Difference over sum of the numbers of words with at least one capital letter; 0 without any."""
    n = lambda c: F.size(F.filter(extract_all(c, WORD), lambda w: w.rlike(r"\p{Lu}")))
    return _difference(n(src), n(tgt), absolute)


def allcaps_word_ratio(src: Column | str, tgt: Column | str, absolute: bool = False, min_caps: int = 2) -> Column:
    """The same for words of capital letters only."""
    n = lambda c: F.size(extract_entities(c, "allcaps", min_caps))
    return _difference(n(src), n(tgt), absolute)
