"""Names as tokens and bigrams, in built-in expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def norm(name: Column | str) -> Column:
    """Lower case, punctuation but ``#`` as space, single spaces; null stays null."""
    name = F.col(name) if isinstance(name, str) else name
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(name), r"[^\p{L}\p{N}# ]", " "), " +", " "))


def tokens(name: Column | str) -> Column:
    """Distinct tokens of the normalised name; none for a blank name."""
    parts = F.filter(F.split(norm(name), " "), lambda t: t != "")
    return F.array_distinct(F.coalesce(parts, F.array().cast("array<string>")))


def bigrams(name: Column | str, multiset: bool = False) -> Column:
    """Adjacent character pairs of the normalised name, spaces included; distinct unless ``multiset``."""
    n = F.coalesce(norm(name), F.lit(""))
    size = F.char_length(n)
    pairs = F.when(
        size >= 2, F.transform(F.sequence(F.lit(1), size - 1), lambda i: F.substr(n, i, F.lit(2)))
    ).otherwise(F.array().cast("array<string>"))
    return pairs if multiset else F.array_distinct(pairs)
