"""Positive evidence: claims that two names stand for one thing."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Text patterns, each with the two names as its groups.
PATTERNS = {
    "also known as": r"([\w#][\w# ]*?),? also known as (?:the )?([\w#][\w# ]*)",
    "whose nickname is": r"([\w#][\w# ]*?),? whose nickname is (?:the )?([\w#][\w# ]*)",
}
_LINKS = {
    "html": (r"<a href=\"/([^\"]*)\">([^<]*)</a>", 1, 2),
    "wiki": (r"\[\[([^\]|]*)\|([^\]]*)\]\]", 1, 2),
}


def _claims(df: DataFrame, source: str) -> DataFrame:
    """Counted claims of distinct non-blank names; a self claim says nothing."""
    return (
        df.where("x is not null and y is not null and x <> '' and y <> '' and x <> y")
        .groupBy("x", "y")
        .agg(F.count(F.lit(1)).alias("t"))
        .select(F.lit(source).alias("source"), "x", "y", "t", F.lit(None).cast("double").alias("score"))
    )


def redirect_claims(df: DataFrame, src: str, dst: str) -> DataFrame:
    """A page that only stands for another."""
    return _claims(df.select(F.col(src).alias("x"), F.col(dst).alias("y")), "redirect")


def link_claims(df: DataFrame, text_col: str, syntax: str = "html") -> DataFrame:
    """Anchor texts with the titles they lead to, counted over all texts."""
    pattern, target, surface = _LINKS[syntax]
    hits = F.arrays_zip(
        F.regexp_extract_all(text_col, F.lit(pattern), F.lit(surface)).alias("x"),
        F.regexp_extract_all(text_col, F.lit(pattern), F.lit(target)).alias("y"),
    )
    return _claims(df.select(F.explode(hits).alias("h")).select("h.x", "h.y"), "link")


def disambiguation_claims(df: DataFrame, phrase: str, titles: str) -> DataFrame:
    """A phrase with each of its senses; ``titles`` is an array."""
    return _claims(df.select(F.col(phrase).alias("x"), F.explode(titles).alias("y")), "disambiguation")


def pattern_claims(df: DataFrame, text_col: str, patterns: dict[str, str] | None = None) -> DataFrame:
    """Names joined by a cue phrase; one scan for all patterns."""
    patterns = patterns or PATTERNS
    both = [
        F.arrays_zip(
            F.regexp_extract_all(text_col, F.lit(p), F.lit(1)).alias("x"), F.regexp_extract_all(text_col, F.lit(p), F.lit(2)).alias("y")
        )
        for p in patterns.values()
    ]
    every = F.concat(*both) if len(both) > 1 else both[0]
    return _claims(df.select(F.explode(every).alias("h")).select(F.trim("h.x").alias("x"), F.trim("h.y").alias("y")), "pattern")


def count_weight(t: Column | str) -> Column:
    """Weight of a claim seen t times: none below 1, then a logistic curve from one half to one."""
    t = F.col(t) if isinstance(t, str) else t
    return F.when(t <= 0, F.lit(0.0)).otherwise(1.0 / (1.0 + F.exp(1.0 - t)))
