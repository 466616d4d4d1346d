"""From claims of many sources to one weight per pair."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxalign.evidence.positive import count_weight

#: How each source scores: counts by the logistic curve, similarities as they are.
SOURCES: dict[str, Callable[[], Column]] = {
    "link": lambda: count_weight("t"),
    "redirect": lambda: count_weight("t"),
    "disambiguation": lambda: count_weight("t"),
    "pattern": lambda: count_weight("t"),
    "weighted_jaccard": lambda: F.col("score"),
    "token_jaccard": lambda: F.col("score"),
    "bigram_dice": lambda: F.col("score"),
}


def score_claims(claims: DataFrame, sources: dict[str, Callable[[], Column]] | None = None) -> DataFrame:
    """Claims with ``score`` filled by their source; counts are summed over both directions first.

    A source that is not registered keeps the score it came with. A score outside [0, 1] is
    an error, raised when the row is read.
    """
    sources = sources or SOURCES
    undirected = (
        claims.where("x <> y")
        .groupBy("source", F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"))
        .agg(F.sum("t").alias("t"), F.max("score").alias("score"))
    )
    value = F.col("score")
    for name, scorer in sources.items():
        value = F.when(F.col("source") == name, scorer()).otherwise(value)
    out = undirected.withColumn("score", value)
    bad = (F.col("score") < 0) | (F.col("score") > 1)
    checked = F.when(bad, F.raise_error(F.concat(F.lit("score outside [0, 1]: "), F.col("score").cast("string")))).otherwise(F.col("score"))
    return out.withColumn("score", checked.cast("double"))


def noisy_or(scored: DataFrame, by: tuple[str, str] = ("x", "y")) -> DataFrame:
    """``u, v, w``: the chance that at least one source is right, one row per unordered pair.

    Several scores of one source are reduced to the largest before sources are combined.
    """
    a, b = by
    u, v = F.least(a, b).alias("u"), F.greatest(a, b).alias("v")
    single = scored.where(f"{a} <> {b}").groupBy("source", u, v).agg(F.max("score").alias("a"))
    return single.groupBy("u", "v").agg((1.0 - F.product(1.0 - F.coalesce("a", F.lit(0.0)))).alias("w"))


def drop_weak(edges: DataFrame, min_w: float = 0.005) -> DataFrame:
    """Edges of at least the cut-off; doubles are compared after rounding to nine digits."""
    return edges.where(F.round("w", 9) >= min_w)
