"""Keywords: canonical text of values, tokens, hashes, stems. Built-in expressions only."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

NOT_WORD = r"[^\p{L}\p{N}]+"
#: Stop words that the publisher may pass; English, French, German and Spanish function words.
STOP_WORDS = ("a", "an", "and", "any", "as", "der", "die", "el", "es", "et", "in", "is", "la", "le", "les", "no", "of", "on", "the", "this", "to", "und", "y")


def fold(text: Column, case: str = "fold") -> Column:
    return F.lower(F.trim(text)) if case == "fold" else text


def canonical(column: Column, kind: str, case: str = "fold") -> Column:
    """The one text by which a value is known; null stays null and is no keyword.

    Times at midnight are dates; doubles have two decimals; binary values can't be published."""
    if kind == "string":
        return fold(column, case)
    if kind in ("double", "float"):
        return column.cast("decimal(18,2)").cast("string")
    if kind.startswith("timestamp"):
        at = column.cast("timestamp_ntz")
        return F.when(at == F.date_trunc("day", at), F.date_format(at, "yyyy-MM-dd")).otherwise(F.date_format(at, "yyyy-MM-dd'T'HH:mm:ss"))
    if kind == "binary":
        raise ValueError("binary columns have no keywords")
    return fold(column.cast("string"), case)


def tokens(text: Column, stop_words: tuple[str, ...] = (), case: str = "fold") -> Column:
    """Distinct words of a text, without stop words."""
    words = F.filter(F.split(F.lower(text) if case == "fold" else text, NOT_WORD), lambda w: w != "")
    if stop_words:
        words = F.array_except(words, F.array(*map(F.lit, stop_words)))
    return F.array_distinct(words)


def hashed(keyword: Column, how: str = "xx64", bits: int | None = None) -> Column:
    """64-bit hash, or the first 60 bits of md5, which SQL engines agree on; bits cuts it (to force collisions in tests)."""
    if how == "xx64":
        h = F.xxhash64(keyword)
    elif how == "md5":
        h = F.conv(F.substring(F.md5(keyword), 1, 15), 16, 10).cast("long")
    else:
        raise ValueError(f"no such hash: {how}")
    return h if bits is None else h.bitwiseAND(F.lit((1 << bits) - 1))


def stem(word: Column) -> Column:
    """A light English stemmer: plural, -ing, -ed and -ly endings of words that stay long enough."""
    for ending, by in ((r"^(.{3,})ies$", "$1y"), (r"^(.{3,}[^s])s$", "$1"), (r"^(.{3,})(?:ing|edly|ed|ly)$", "$1")):
        word = F.regexp_replace(word, ending, by)
    return word


def title_of(html: Column) -> Column:
    return F.regexp_extract(html, "<title>([^<]*)", 1)
