"""Text columns: words, tokens and seeded hashes. All are built-in expressions (no shuffle, no Python)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD = r"\S+"
LETTER_RUN = r"\p{L}+"
#: letters, digits, or one other sign
TOKEN = r"\p{L}+|\p{N}+|[^\s\p{L}\p{N}]"


def text(c: Column | str) -> Column:
    """A null text counts as an empty one."""
    return F.coalesce(F.col(c) if isinstance(c, str) else c, F.lit(""))


def extract_all(c: Column | str, pattern: str, group: int = 0) -> Column:
    return F.regexp_extract_all(text(c), F.lit(pattern), F.lit(group))


def word_count(c: Column | str, tokenizer: str = "whitespace") -> Column:
    """Number of words: runs without white space, or runs of letters."""
    pattern = {"whitespace": WORD, "letters": LETTER_RUN}[tokenizer]
    return F.size(extract_all(c, pattern))


def letter_words(c: Column | str) -> Column:
    """Letter runs of the lower-cased text."""
    return extract_all(F.lower(text(c)), LETTER_RUN)


def tokens(c: Column | str) -> Column:
    """Letter runs, digit runs and single signs of the lower-cased text."""
    return extract_all(F.lower(text(c)), TOKEN)


def bind(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use`` of a value that is computed once per row, however often ``use`` mentions it."""
    return F.transform(F.array(value), use).getItem(0)


def hash_number(*parts: Column | str) -> Column:
    """A seeded number from 0 to 2^32 - 1, the same on any engine that has md5."""
    joined = F.concat(*[F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(joined), 1, 8), 16, 10).cast("long")


def ratio(a: Column, b: Column, default: float = 0.0) -> Column:
    """a / b, or ``default`` where that is undefined."""
    return F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(default))


def word_window(words: Column, start: Column, n: int, sep: str = " ") -> Column:
    """``n`` words from a zero-based place on, joined; each word is one indexed access."""
    return F.concat_ws(sep, *[F.get(words, start + k) for k in range(n)])


def word_ngrams(words: Column, n: int, sep: str = " ") -> Column:
    """All runs of ``n`` words in order, repeats included; none for shorter arrays."""
    starts = F.sequence(F.lit(0), F.greatest(F.size(words) - n, F.lit(0)))
    return F.when(F.size(words) >= n, F.transform(starts, lambda i: word_window(words, i, n, sep))).otherwise(F.array().cast("array<string>"))
