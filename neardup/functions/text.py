"""Words and normal forms of text as Column expressions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, functions as F

WORD = r"[\p{L}\p{N}]+"
#: Ideographs one by one, other letters and digits in runs.
WORD_HAN = r"\p{IsHan}|[\p{L}\p{N}&&[^\p{IsHan}]]+"
#: Entities that are decoded, the ampersand last. Fixed values.
ENTITIES = [("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&apos;", "'"), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&")]


def tokens(c: Column, lower: bool = True, mode: str = "words", segmenter: Callable[[Column], Column] | None = None) -> Column:
    """Words of a text, in order; empty for null. ``segmenter`` may replace the pattern."""
    if segmenter is not None:
        return segmenter(c)
    pattern = WORD if mode == "words" else WORD_HAN
    found = F.regexp_extract_all(F.lower(c) if lower else c, F.lit(pattern), F.lit(0))
    return F.coalesce(found, F.array().cast("array<string>"))


def normalize(c: Column) -> Column:
    """Case folded, without punctuation, single spaces."""
    return F.array_join(tokens(c), " ")


def unsegmented(c: Column) -> Column:
    """The words without anything between them."""
    return F.array_join(tokens(c), "")


def unescape(c: Column) -> Column:
    for entity, char in ENTITIES:
        c = F.replace(c, F.lit(entity), F.lit(char))
    return c
