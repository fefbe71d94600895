"""Words: the classifier's tokens, and the normalised words of N-gram matching.

SQL twins use the common subset of the regular-expression dialects.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MARKS = r"[^\p{L}\p{N}]"


def tokens(text: Column) -> Column:
    """Lower-cased white-space tokens without empty ones; null is an empty list."""
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"\s"), lambda w: w != "")


def tokens_sql(text: str) -> str:
    return rf"list_filter(string_split_regex(lower(coalesce({text}, '')), '\s'), lambda w: w <> '')"


def normalised(word: Column, marks: str = MARKS) -> Column:
    """Lower case, punctuation removed."""
    return F.regexp_replace(F.lower(word), marks, "")


def normalised_sql(word: str, marks: str = MARKS) -> str:
    return f"regexp_replace(lower({word}), '{marks}', '', 'g')"


def raw_words(text: Column) -> Column:
    """Pieces between single white-space characters, empty ones kept, so offsets can be told from lengths."""
    return F.split(F.coalesce(text, F.lit("")), r"\s")


def raw_words_sql(text: str) -> str:
    return rf"string_split_regex(coalesce({text}, ''), '\s')"


def gram_words(text: Column, marks: str = MARKS) -> Column:
    """array<struct<w, i>>: normalised non-empty words and their place among the raw pieces."""
    named = F.transform(raw_words(text), lambda w, i: F.struct(normalised(w, marks).alias("w"), i.alias("i")))
    return F.filter(named, lambda x: x["w"] != "")


def plain_words(text: Column, marks: str = MARKS) -> Column:
    """array<string> of normalised non-empty words."""
    return F.filter(F.transform(raw_words(text), lambda w: normalised(w, marks)), lambda w: w != "")


def plain_words_sql(text: str, marks: str = MARKS) -> str:
    return f"list_filter(list_transform({raw_words_sql(text)}, lambda w: {normalised_sql('w', marks)}), lambda w: w <> '')"


def grams(words: Column, n: int) -> Column:
    """array<string> of the n-grams of an array of words; fewer than n words give none."""
    last = F.size(words) - n
    every = F.transform(F.sequence(F.lit(0), F.greatest(last, F.lit(0))), lambda k: F.array_join(F.slice(words, k + 1, n), " "))
    return F.when(last >= 0, every).otherwise(F.array().cast("array<string>"))


def grams_sql(words: str, n: int | str) -> str:
    """List of the n-grams of a list of words."""
    return f"list_transform(range(0, greatest(len({words}) - {n} + 1, 0)), lambda k: array_to_string({words}[k + 1 : k + {n}], ' '))"
