"""Token sets of record texts, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def word_list(text: Column) -> Column:
    """Lower-case runs of letters and digits, in order."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"[\p{L}\p{N}]+"), 0)


def word_set(text: Column) -> Column:
    return F.array_distinct(word_list(text))


def qgrams(text: Column, q: int) -> Column:
    """Distinct character q-grams of the lower-case text; a shorter text is its own gram."""
    low = F.lower(F.coalesce(text, F.lit("")))
    grams = F.transform(F.sequence(F.lit(1), F.length(low) - (q - 1)), lambda i: F.substr(low, i, F.lit(q)))
    return F.when(F.length(low) == 0, F.array().cast("array<string>")).when(F.length(low) <= q, F.array(low)).otherwise(F.array_distinct(grams))


def shingles(text: Column, k: int) -> Column:
    """Distinct runs of k words; a shorter text is one run of all its words."""
    words = word_list(text)
    runs = F.transform(F.sequence(F.lit(1), F.size(words) - (k - 1)), lambda i: F.array_join(F.slice(words, i, F.lit(k)), " "))
    return F.when(F.size(words) == 0, F.array().cast("array<string>")).when(F.size(words) <= k, F.array(F.array_join(words, " "))).otherwise(F.array_distinct(runs))


def field_tokens(split: list[Column], whole: list[Column]) -> Column:
    """Blank-separated words of some fields and the whole values of others, lower-case."""
    parts = [F.split(F.lower(F.coalesce(c, F.lit(""))), " +") for c in split] + [F.array(F.lower(F.coalesce(c, F.lit("")))) for c in whole]
    return F.array_distinct(F.filter(F.concat(*parts), lambda t: t != ""))


def strip_html(html: Column) -> Column:
    bare = F.regexp_replace(html, r"(?is)<(?:script|style)\b.*?</(?:script|style)\s*>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, r"<[^>]*>", " "), r"\s+", " "))
