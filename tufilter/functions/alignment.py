"""Length scores and agreement of languages (columns only)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from tufilter.functions.text import ratio, text, word_count

#: variance of the length difference per character, and half of it for the symmetric score
CLASSIC_VARIANCE = 6.8
SYMMETRIC_VARIANCE = 3.4


def segment_length(c: Column | str, unit: str = "chars") -> Column:
    return F.length(text(c)) if unit == "chars" else word_count(c)


def length_score(src: Column | str, tgt: Column | str, variant: str = "symmetric", unit: str = "chars", absolute: bool = False, slope: float = 1.0) -> Column:
    """Normalised length difference of two segments; 0 where it is undefined (two empty sides).

    ``symmetric``: source minus target over the root of 3.4 times the sum; antisymmetric under a swap of sides.
    ``classic``: target minus ``slope`` times source over the root of 6.8 times the source.
    """
    a, b = segment_length(src, unit).cast("double"), segment_length(tgt, unit).cast("double")
    if variant == "symmetric":
        score = ratio(a - b, F.sqrt(F.lit(SYMMETRIC_VARIANCE) * (a + b)))
    elif variant == "classic":
        score = ratio(b - F.lit(slope) * a, F.sqrt(F.lit(CLASSIC_VARIANCE) * a))
    else:
        raise ValueError(f"unknown variant {variant}")
    return F.abs(score) if absolute else score


def length_score_ok(score: Column, lo: float = -4.0, hi: float = 4.0) -> Column:
    """Closed interval: both ends pass."""
    return score.between(lo, hi)


def lang_match(src_det: Column, src_lang: Column, tgt_det: Column, tgt_lang: Column) -> Column:
    """1 where detected and declared languages agree on both sides, else 0."""
    return F.coalesce(((src_det == src_lang) & (tgt_det == tgt_lang)).cast("int"), F.lit(0))
