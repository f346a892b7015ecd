"""Text columns: 3-grams, similarity kernels, normal forms, platform-name hints."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from stopaudit.functions.geo import bind


def trigrams(text: Column, pad: int = 2, distinct: bool = True) -> Column:
    """3-grams of the lower-cased text between ``pad`` blanks; none for null or blank texts. Linear in the text."""
    framed = F.concat(F.lit(" " * pad), F.lower(F.trim(text)), F.lit(" " * pad))
    last = lambda c: F.greatest(F.size(c) - 3, F.lit(0))
    grams = bind(F.split(framed, ""), lambda c: F.transform(F.sequence(F.lit(0), last(c)), lambda i: F.concat_ws("", F.get(c, i), F.get(c, i + 1), F.get(c, i + 2))))
    found = F.array_distinct(grams) if distinct else grams
    return F.when(F.length(F.trim(text)) > 0, found).otherwise(F.array().cast("array<string>"))


def shared_grams(a: Column, b: Column) -> Column:
    """Number of 3-grams in both sets."""
    return F.size(F.array_intersect(a, b))


def dice(a: Column, b: Column) -> Column:
    """Twice the shared 3-grams over all, from two sets."""
    total = F.size(a) + F.size(b)
    return F.when(total > 0, 2.0 * shared_grams(a, b) / total).otherwise(0.0)


def edit_similarity(a: Column, b: Column) -> Column:
    """One less the edit distance over the longer length."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest > 0, 1.0 - F.levenshtein(a, b) / longest).otherwise(1.0)


def token_sort(text: Column) -> Column:
    """Lower-cased words in order of the alphabet."""
    return F.array_join(F.array_sort(F.filter(F.split(F.lower(F.trim(text)), r"[ ]+"), lambda w: w != "")), " ")


def expand(text: Column, words: dict[str, str]) -> Column:
    """Whole words replaced after a table of abbreviations."""
    table = F.create_map(*[F.lit(x) for pair in words.items() for x in pair])
    return F.array_join(F.transform(F.split(text, " "), lambda w: F.coalesce(F.try_element_at(table, F.lower(w)), w)), " ")


def fold_ascii(text: Column) -> Column:
    """Characters beyond ASCII as question marks, for engines that count bytes."""
    return F.regexp_replace(text, r"[^\x00-\x7F]", "?")


def platform_hint(label: Column) -> Column:
    """Why a faulty label may be a platform's name: numeric, letter, mixed, token, or null."""
    text = F.trim(label)
    return (
        F.when(text.rlike(r"^[0-9]+$"), "numeric")
        .when(text.rlike(r"^[A-Za-z]$"), "letter")
        .when(text.rlike(r"^([0-9]+[A-Za-z]|[A-Za-z][0-9]+)$"), "mixed")
        .when(text.rlike(r"^[^ ]+ +([0-9]+|[A-Za-z]|[0-9]+[A-Za-z]|[A-Za-z][0-9]+)$"), "token")
    )
